"""Column-domain discovery on Spark."""
