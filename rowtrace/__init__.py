"""Row-level lineage for Spark pipelines: which source rows produced the rows of a derived table."""
