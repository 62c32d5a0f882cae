"""Training-data operators: deduplication, filtering, archives, token output, scoring, mixing and packing.

Nothing else in the library imports this subpackage.
"""
