"""Functions for SQL text."""
