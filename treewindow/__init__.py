"""Incremental sliding-window aggregation on Spark with contraction trees."""

__version__ = "0.1.0"
