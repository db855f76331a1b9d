"""Training-data operators: deduplication, tokenisation, filters, sharding, packing."""
