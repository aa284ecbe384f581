"""Relation filters: label relations, tree and star reducers, candidate sets."""
