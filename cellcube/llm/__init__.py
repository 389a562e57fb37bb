"""Operators of a large-scale training-data pipeline.

Nothing else in the library imports this subpackage.  Every operator has its
own module; ``registry`` names the queries that apply them to whole tables.
"""
