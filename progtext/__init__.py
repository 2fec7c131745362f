"""Progressive, sample-based term-frequency analytics on Spark."""
