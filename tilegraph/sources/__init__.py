"""Inputs: given tables, derived graphs, generated graphs, edge lists, stored tiles."""
