"""Measures, and functions for SQL users."""
