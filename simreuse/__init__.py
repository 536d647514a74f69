"""Similarity-based computation reuse for numeric row matrices, on PySpark."""
