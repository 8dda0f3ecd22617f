"""Discovery of event queries on Spark."""
