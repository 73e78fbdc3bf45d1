"""Fits and queries over streams."""
