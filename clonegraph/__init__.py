"""Subgraph-clone search and corpus operators on Spark DataFrames."""
