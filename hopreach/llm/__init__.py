"""Training-data operators: formatting, packing, filtering, deduplication, sharding.

Nothing else in the library imports this subpackage.
"""
