"""Aggregates over uncertain rows (each with an existence probability), on Spark."""
