"""Datasets, query windows, and stored density files."""
