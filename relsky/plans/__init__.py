"""Whole queries, baselines, measures and workloads."""
