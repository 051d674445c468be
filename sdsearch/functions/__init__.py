"""Skeletons, distances and the functions registered for SQL."""
