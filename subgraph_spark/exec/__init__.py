"""Enumeration: physical operators, kernels and the end-to-end call."""
