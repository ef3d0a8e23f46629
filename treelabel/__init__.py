"""Insert-friendly, order-preserving labels for trees, as Spark DataFrame operations."""
