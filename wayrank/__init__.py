"""Importance-weighted trajectory search on Spark."""
