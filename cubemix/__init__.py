"""Compact probabilistic models of data cubes on Spark DataFrames."""

__version__ = "0.1.0"
