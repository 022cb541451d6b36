"""Training-data operators: deduplication, privacy, formatting, scoring, mixing, packing."""
