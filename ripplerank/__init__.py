"""Relevance of graph nodes by random walks, on Spark DataFrames."""
