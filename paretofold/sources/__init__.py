"""Stored cores, generated data and query workloads."""
