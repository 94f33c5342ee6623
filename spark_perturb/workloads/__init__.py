"""Experiments and queries on the given tables."""
