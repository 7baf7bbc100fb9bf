"""Training-data operators: tokenising, deduplication, filtering, privacy and packing.

Nothing else in the library imports this subpackage.
"""
