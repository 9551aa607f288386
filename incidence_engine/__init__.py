"""Hypergraph analytics on Spark DataFrames."""
