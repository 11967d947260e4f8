"""Exact similarity joins on Spark."""
