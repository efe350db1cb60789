"""Training-data operators: extraction, deduplication, scoring, mixing, counting.

Nothing else in the library imports this subpackage.
"""
