"""Hypergraph clustering on Spark DataFrames."""
