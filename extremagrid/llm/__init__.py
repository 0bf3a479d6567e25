"""Training-data operators: packing, token store, filters, deduplication, sharding.

Nothing else in the library imports this subpackage.
"""
