"""Ranked retrieval over implicit tuple spaces on Spark."""
