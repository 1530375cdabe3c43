"""Mixture measures over event streams."""
