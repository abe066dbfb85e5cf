"""Density-biased sampling over spatially packed data, on Spark."""

__version__ = "0.1.0"
