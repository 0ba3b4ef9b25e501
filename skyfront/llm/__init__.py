"""Training-data operators: sharding, deduplication, classification, tokens, packing."""
