"""Operators of a training-data pipeline: one module an operator, thin contract queries in ``contracts``."""
