"""Operators of a training-data pipeline: dedup, scans, sharding, packing, counts, rules."""
