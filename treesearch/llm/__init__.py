"""Training-data operators: mixing, deduplication, extraction, scoring, media, archives, search.

Nothing outside this subpackage imports it.
"""
