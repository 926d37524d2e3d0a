"""Outliers over event streams."""
