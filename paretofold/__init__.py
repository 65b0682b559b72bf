"""Subspace Pareto fronts over horizontally distributed data, on Spark."""

__version__ = "0.1.0"
