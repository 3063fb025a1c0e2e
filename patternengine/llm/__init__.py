"""Operators of a training-data pipeline: scoring, deduplication, extraction, formatting, quality and sharding.

Nothing outside this subpackage imports it; ``registry`` lists its queries.
"""
