"""Constant-round distributed geometric indexes on PySpark."""
