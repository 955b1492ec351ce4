"""Column expressions: grid, curves."""
