"""Operators of a large-scale training-data pipeline.

Nothing outside this subpackage imports it.  Every operator takes a DataFrame
and returns one; ``queries`` binds them to the given tables.
"""
