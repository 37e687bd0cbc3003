"""Training-data operators: quality rules, deduplication, packing, scoring and scanning."""
