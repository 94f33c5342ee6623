"""Small-domain randomization of a sensitive column: plans, publishing, estimates, audits, baselines, workloads."""
