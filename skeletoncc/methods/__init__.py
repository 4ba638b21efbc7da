"""Decomposition, co-clustering, baselines and measures."""
