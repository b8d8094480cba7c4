"""Exact inference on tree-shaped discrete factor graphs with Spark DataFrames."""
