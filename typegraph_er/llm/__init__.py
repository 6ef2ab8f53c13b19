"""Training-data operators: deduplication, mixing, packing, scans, filters, extraction."""
