"""Workload-aware sampling for approximate aggregation answers, on Spark DataFrames."""
