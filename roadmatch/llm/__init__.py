"""Operators of a large-scale training-data pipeline.

Nothing else in the package imports this subpackage; it may be removed whole.
"""
