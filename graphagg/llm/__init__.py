"""Operators of a training-data pipeline. Nothing else in graphagg imports this subpackage."""
