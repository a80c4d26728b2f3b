"""Frontiers over streams."""
