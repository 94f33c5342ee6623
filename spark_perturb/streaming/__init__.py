"""Randomizing and estimating unbounded tables."""
