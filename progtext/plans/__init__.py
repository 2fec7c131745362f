"""From a statement to a plan to a stream of refined answers."""
