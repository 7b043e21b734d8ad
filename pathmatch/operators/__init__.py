"""Operators on graphs and tables."""
