"""Kernels and Spark operators: cores, fronts, merges and relatives."""
