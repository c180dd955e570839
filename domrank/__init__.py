"""Ranking of rows by how many other rows they dominate, on Spark."""
