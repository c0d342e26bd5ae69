"""Training-data operators: deduplication, formatting, scoring, extraction, counting, mixing.

Nothing outside this subpackage imports it.
"""
