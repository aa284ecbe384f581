"""Labelled subgraph matching on Spark: relations, semi-join filters, density plans, multiway joins."""
