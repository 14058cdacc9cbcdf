"""Scalar functions: on columns, on numbers, and as user-defined functions."""
