"""Cubes kept up to date from streams."""
