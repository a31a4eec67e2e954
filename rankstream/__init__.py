"""Approximate order statistics for Spark DataFrames, with certificates."""

__version__ = "0.1.0"
