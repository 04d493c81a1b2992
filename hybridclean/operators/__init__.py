"""Operators around the cleaning methods."""
