"""Operators of a training-data pipeline. Nothing else in coldstore imports this subpackage."""
