"""Operators of a large-scale training-data pipeline.

Nothing else in the package imports this subpackage; the query registry adds
its queries only when it can be imported.
"""
