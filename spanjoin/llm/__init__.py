"""Operators of a training-data pipeline: filters, sharding, tokens, packing, near-duplicates, quality, language."""
