"""Searches for maximal uncovered patterns."""
