"""Relational operators around the graph methods."""
