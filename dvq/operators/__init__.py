"""Builders, merges, estimates, maintenance, baselines and reports."""
