"""Training-data operators: scoring, fixity, encoding, deduplication, formatting, mixing and search.

Nothing outside this subpackage imports it.
"""
