"""Density files kept up to date from streams."""
