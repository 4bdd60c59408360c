"""Operators of a large-scale training-data pipeline (a subpackage nothing else in the library imports)."""
