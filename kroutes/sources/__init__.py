"""Graph sources: Parquet tables, edge-list files, and the graphs derived from the given tables."""
