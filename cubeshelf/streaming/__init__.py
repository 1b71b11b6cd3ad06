"""Maintenance of views from streams."""
