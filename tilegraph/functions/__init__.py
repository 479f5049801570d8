"""Column functions: curve positions and their SQL registration."""
