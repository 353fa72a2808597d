"""Operators of a training-data pipeline: dedup, mixing, encoding, quality, archives, sharding.

Nothing outside this subpackage imports it; it may be removed as a whole.
"""
