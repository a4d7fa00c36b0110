"""Segment-and-outlier storage and dual-mode query processing for numeric time series on Spark."""

__version__ = "0.1.0"
