"""Workloads, query rewriting, tuning and experiments."""
