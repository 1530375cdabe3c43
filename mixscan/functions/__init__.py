"""Measures of mixture and the functions registered for SQL users."""
