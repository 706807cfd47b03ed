"""Training-data operators: deduplication, packing, formatting, filtering, tokenising and vector search.

Nothing else in the library imports this subpackage.
"""
