"""Training-data operators: tokens, extraction, packing, deduplication, search, toxicity, secrets."""
