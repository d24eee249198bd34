"""Ranking of uncertain objects on Spark."""
