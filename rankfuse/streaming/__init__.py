"""Ranked joins and window aggregates over streams."""
