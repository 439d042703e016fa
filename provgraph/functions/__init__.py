"""SQL functions over lineage ids and paths."""
