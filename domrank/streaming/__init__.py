"""Continuous forms."""
