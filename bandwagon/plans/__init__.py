"""Whole plans: clustering loops, models, workloads."""
