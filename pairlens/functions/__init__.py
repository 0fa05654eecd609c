"""Predicates, distributions and SQL functions."""
