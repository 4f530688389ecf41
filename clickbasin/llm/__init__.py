"""Training-data operators: scoring, tokenising, search, media, toxicity, dedup, quality and packing."""
