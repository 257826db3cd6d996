"""Training-data operators: quality, tokenizing, sharding, deduplication, extraction, packing."""
