"""Approximate-substring counting and cardinality estimation on Spark."""

__version__ = "0.1.0"
