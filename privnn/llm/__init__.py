"""Operators of a training-data pipeline: deduplication, packing, filtering, formatting.

Nothing outside this subpackage imports it.
"""
