"""Whole experiments: sweeps, summaries and plan choice."""
