"""Probabilistic skylines over uncertain objects on Spark."""
