"""One uniform, always-current sample per relation, on Spark."""
