"""Near-duplicate clustering of large, continuously updated collections on Spark."""
