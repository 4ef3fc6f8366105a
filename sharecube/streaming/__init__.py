"""Shares and cubes over event streams."""
