"""Operators of a training-data pipeline: search, tokens, duplicates, filters, packing."""
