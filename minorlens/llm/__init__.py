"""Operators of a training-data pipeline: dedup, filters, token counts, packing.

Self-contained: nothing else in the library imports this subpackage.
"""
