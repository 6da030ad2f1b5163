"""Approximate answers over arbitrary subsets of very large tables, on Spark."""
