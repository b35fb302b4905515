"""Training-data operators: dedup, packing, privacy, formatting, tokenising and quality.

Nothing outside this subpackage imports it.
"""
