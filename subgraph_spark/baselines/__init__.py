"""Baselines: candidate pruning, cardinality and path orders, exploration and join systems."""
