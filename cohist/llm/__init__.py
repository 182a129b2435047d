"""Training-data operators: scoring, search, language, quality, near duplicates, secrets, mixing, tokens, chat."""
