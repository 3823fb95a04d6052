"""Operators for large training-data pipelines (deduplication, privacy, filtering, packing, sharding).

The subpackage stands alone: nothing else in the library imports it, and it
imports nothing from the rest of the library.
"""
