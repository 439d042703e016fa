"""Data-flow lineage on Spark."""
