"""Operators for training-data pipelines. Nothing else in packdex imports this subpackage."""
