"""Rollups over streams."""
