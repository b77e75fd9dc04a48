"""Load-time indexing and co-located joins for Spark, with the baselines and
measures they are compared by."""
