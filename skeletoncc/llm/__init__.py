"""Training-data operators: deduplication, search, quality, secrets, tokens, mixing."""
