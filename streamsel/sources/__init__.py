"""Table and file sources, sinks, and the sparse-triplet data source."""
