"""Training-data operators: filtering, deduplication, mixing, packing, archives and counts for text tables.

Nothing outside this subpackage imports it.
"""
