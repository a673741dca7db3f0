"""Workloads on the given tables, and whole pipelines."""
