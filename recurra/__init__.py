"""Recursive queries, fixpoints and their cost accounting on Spark DataFrames."""

__version__ = "0.1.0"
