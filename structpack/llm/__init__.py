"""Training-data operators: deduplication, quality, formatting, scoring, mixing, packing and archives."""
