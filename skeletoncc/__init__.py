"""Sampled co-clustering of very large matrices on Spark DataFrames."""
