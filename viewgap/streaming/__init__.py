"""Structured Streaming forms of features, dispersion, alerts and online measures."""
