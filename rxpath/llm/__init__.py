"""Training-data operators: search, deduplication, filtering, tokenizing, packing.

Nothing else in the library imports this subpackage.
"""
