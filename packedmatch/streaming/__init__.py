"""Searches over streams."""
