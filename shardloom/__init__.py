"""Size-bounded sharding of very large graphs on Spark."""
