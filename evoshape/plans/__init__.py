"""Costs, baselines and experiment workloads."""
