"""Join-size estimation on Spark."""
