"""Interval analytics on Spark DataFrames, and tools for large training corpora."""
