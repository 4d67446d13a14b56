"""Difference metrics and removable aggregates."""
