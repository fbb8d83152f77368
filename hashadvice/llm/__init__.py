"""Training-data operators: dedup, secrets, language, scoring, tokens, packing, search."""
