"""Scores, portable expressions, and the SQL-facing functions."""
