"""Contrast counts over streams."""
