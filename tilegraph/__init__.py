"""Curve-ordered tile graph analytics on PySpark."""
