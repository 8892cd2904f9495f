"""Exact subgraph matching on Spark: pair index, two-sided pruning, baselines and measures."""
