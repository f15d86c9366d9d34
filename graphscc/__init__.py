"""Strongly connected components of very large directed graphs on Spark."""

__version__ = "0.1.0"
