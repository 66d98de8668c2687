"""Strongly connected components of very large directed graphs on Spark DataFrames."""
