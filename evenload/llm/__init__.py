"""Training-data operators: packing, sharding, decontamination, scoring, deduplication, formatting.

Nothing outside this subpackage imports it; it can be deleted without touching the rest.
"""
