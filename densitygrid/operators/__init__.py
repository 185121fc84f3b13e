"""Density files, packed trees, estimators and measures; all take and return DataFrames."""
