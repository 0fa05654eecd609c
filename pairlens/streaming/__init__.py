"""Upkeep of a profile by a stream of batches."""
