"""Approximate matching over streams."""
