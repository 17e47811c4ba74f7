"""Training-data operators: sharding, deduplication, language ID, filters, packing.

Nothing else in the package imports this subpackage.
"""
