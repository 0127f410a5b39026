"""Breadth-first exploration of very large graphs on Spark DataFrames."""
