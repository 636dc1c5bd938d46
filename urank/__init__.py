"""Rank-based nearest neighbours over uncertain objects, on Spark DataFrames."""

__version__ = "0.1.0"
