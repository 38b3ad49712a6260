"""Operators of a training-data pipeline: search, language, licence, quality, near-duplicates, toxicity, URLs, mixing, personal data, tokens."""
