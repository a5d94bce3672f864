"""Graph sources and sinks: label store in Parquet, graph CSV, the commerce graph over the given tables."""
