"""Operators for preparing training data: search, deduplication, tokens, archives."""
