"""Operators of a training-data pipeline: decontamination, near-duplicates, search, extraction,
repeats, archives, lines, mixing, toxicity and sharding.

Nothing outside this subpackage imports it.
"""
