"""Specifications, cost models, criteria and experiment plans."""
