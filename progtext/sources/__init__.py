"""Reading tables and turning them into text collections."""
