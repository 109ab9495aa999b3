"""Operators of a training-data pipeline. Nothing else in lexseg imports this subpackage."""
