"""Backbone arithmetic, queries, probes and the planner."""
