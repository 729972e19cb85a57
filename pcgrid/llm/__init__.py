"""Operators of a training-data pipeline: scans, extraction, de-duplication, packing.

Nothing else in the library imports this subpackage.
"""
