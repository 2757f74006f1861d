"""Specifications, joins, indexes and counting plans."""
