"""Reuse of trained models as query results, on PySpark."""
