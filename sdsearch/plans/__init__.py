"""Whole searches, baselines, measures and workloads."""
