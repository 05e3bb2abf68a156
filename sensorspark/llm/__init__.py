"""Training-data operators: packing, sharding, revisits, near-duplicates, mixing, filters, search, secrets.

Nothing else in the library imports this subpackage.
"""
