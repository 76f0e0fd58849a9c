"""Rule nets as data on Spark: storage, retrieval, closure, cost model."""
