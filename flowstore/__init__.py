"""Flow-aware packet store on Spark: assembly, placement, two-stage index, query and deduplication."""
