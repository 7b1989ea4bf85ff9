"""Recursive tile layouts and recursive matrix products on Spark DataFrames."""

__version__ = "0.1.0"
