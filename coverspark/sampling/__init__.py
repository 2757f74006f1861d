"""Samplers and estimators for approximate coverage."""
