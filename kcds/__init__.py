"""Exact k-clique densest subgraphs on Spark DataFrames."""
