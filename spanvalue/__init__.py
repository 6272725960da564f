"""Combined interval-and-value search on Spark."""
