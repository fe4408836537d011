"""Operators of a training-data pipeline. Nothing else in ``veil`` imports this subpackage."""
