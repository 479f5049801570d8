"""Choices made before a run: engine, sizes, capacity."""
