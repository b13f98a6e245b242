"""Hotspots over event streams."""
