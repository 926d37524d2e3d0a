"""Geometry and cost models: plain numbers and Spark expressions."""
