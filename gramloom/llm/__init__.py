"""Training-data operators: archives, deduplication, filtering, scoring and packing.

Nothing outside this subpackage imports it.
"""
