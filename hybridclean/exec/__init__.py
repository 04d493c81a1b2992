"""Partitioning of joins over several variables."""
