"""Training-data operators: deduplication, filtering, mixing, packing, scanning.

Nothing else in the library imports this subpackage.
"""
