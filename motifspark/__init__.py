"""Labelled subgraph matching on Spark DataFrames."""
