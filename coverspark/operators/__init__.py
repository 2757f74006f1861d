"""Relational operators around the coverage methods, free of input and output."""
