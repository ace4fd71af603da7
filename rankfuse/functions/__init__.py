"""Monotone score functions and similarity grades."""
