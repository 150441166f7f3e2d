"""Training-data operators: sharding, deduplication, quality, tokens, extraction, packing."""
