"""Closed-form parameters, keyed digests and derived secrets."""
