"""Operators of a training-data pipeline: scanning, deduplication, search, packing, mixing and encoding of text corpora.

Nothing else in the library imports this subpackage.
"""
