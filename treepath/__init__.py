"""Approximate path queries over tree-shaped documents, on Spark DataFrames."""
