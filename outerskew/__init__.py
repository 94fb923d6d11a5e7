"""Skew-resistant outer joins of large tables on Spark."""
