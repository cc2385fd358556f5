"""Caption/image pair corpora on Spark: ingest, annotate, filter, describe, evaluate."""
