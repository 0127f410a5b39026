"""Operators of a training-data pipeline: text, token, media and page tables."""
