"""Subspace grouping on Spark: one table, every k-column subset of its grouping columns."""

__version__ = "0.1.0"
