"""Spatial-mixture scanning on Spark."""
