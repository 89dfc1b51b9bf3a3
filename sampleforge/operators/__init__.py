"""Sampling operators: tagging, regions, allocation, drawing, estimates, baselines."""
