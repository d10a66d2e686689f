"""Whole queries: top-k plans, baselines and experiment workloads."""
