"""Column expressions: grid cells, window alignment and the space-filling curve."""
