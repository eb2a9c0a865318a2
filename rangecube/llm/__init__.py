"""Operators of a training-data pipeline: dedup, tokenising, packing, archives.

Nothing else in the library imports this subpackage.
"""
