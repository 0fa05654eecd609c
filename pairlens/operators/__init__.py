"""Operators on DataFrames of draws, evidence, candidates and constraints."""
