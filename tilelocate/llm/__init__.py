"""Operators of a training-data pipeline: fingerprints, scans, deduplication, scoring, filters, tokens, packing.

Nothing outside this subpackage imports it; ``queries.QUERIES`` and ``queries.ORACLES`` list what it offers.
"""
