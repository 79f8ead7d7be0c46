"""Training-data operators: deduplication, scans, scoring, mixing, packing and vector search."""
