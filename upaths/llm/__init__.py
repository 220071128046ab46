"""Training-data operators: toxicity, deduplication, formatting, tokenising, mixing, extraction, media."""
