"""Continuous profiling of denial constraints by sampling pairs of rows, on Spark."""
