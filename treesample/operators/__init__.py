"""Sampling, evaluation, estimation, the baselines, workloads and measures."""
