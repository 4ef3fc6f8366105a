"""Percentages between two levels of grouping, on Spark."""
