"""Selectivity estimation for weighted set similarity on Spark."""
