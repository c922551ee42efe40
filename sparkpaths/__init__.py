"""Exact single-source shortest paths on weighted graphs with Spark DataFrames."""
