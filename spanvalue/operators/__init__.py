"""Searches, baselines, measures and workloads."""
