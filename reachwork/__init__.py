"""Spark-first closure and path analytics over directed graphs."""

__version__ = "0.1.0"
