"""Keyword queries answered with small multi-relation databases, on Spark."""
