"""Key-set retrieval engine for Spark: indexes, retrieval, cost accounting and theory."""
