"""Readers of the given tables and of generated interactions."""
