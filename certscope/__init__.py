"""Exploration of very large collections of building certificates on Spark."""
