"""Training-data operators: text filters, extraction, deduplication, mixing.

Nothing outside this subpackage imports it.
"""
