"""Operators of a training-data pipeline: duplicates, extraction, filters, packing.

Nothing else in the library imports this subpackage, so it can be removed as a whole.
"""
