"""Training-data operators: mixing, deduplication, filtering, packing, search.

Nothing outside this subpackage imports it; each module holds one operator and
``queries`` binds the operators to the driver's tables.
"""
