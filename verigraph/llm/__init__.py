"""Operators of a large-scale training-data pipeline, apart from the graph engine."""
