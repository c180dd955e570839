"""Counting, skylines and searches."""
