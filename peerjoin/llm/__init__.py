"""Training-data operators: tokenising, packing, filtering, deduplicating and mixing documents.

Nothing else in the library imports this subpackage.
"""
