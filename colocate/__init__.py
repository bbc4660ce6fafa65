"""Locality-aware data placement on Spark DataFrames."""

__version__ = "0.1.0"
