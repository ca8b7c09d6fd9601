"""Training-data operators: deduplication, tokenisation, scoring, formatting and packing.

Nothing outside this subpackage imports it.
"""
