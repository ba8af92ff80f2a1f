"""Optimal recompression of text collections on Spark."""
