"""Operators of a training-data pipeline: counting, deduplication, decontamination, filters, mixing.

Nothing else in the library imports this subpackage.
"""
