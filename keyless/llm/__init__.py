"""Operators for large-scale training data: quality, privacy, duplicates, sharding, packing, mixing, language."""
