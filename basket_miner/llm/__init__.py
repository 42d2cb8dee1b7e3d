"""Training-data operators: deduplication, decontamination, cleaning, packing, counting, sharding.

Nothing outside this subpackage imports it.
"""
