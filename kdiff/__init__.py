"""Approximate string matching under edit distance, written for Spark."""

__version__ = "0.1.0"
