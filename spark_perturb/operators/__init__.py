"""Dataframe operators: histograms, allocation, randomization, estimates, audits, baselines and measures."""
