"""Whole plans: estimation, baselines, measures, cost models, experiment workloads and their queries."""
