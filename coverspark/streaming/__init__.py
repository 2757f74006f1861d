"""Structured Streaming forms of the coverage methods."""
