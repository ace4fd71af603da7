"""Ranked inputs: from expressions, tables, vectors and banded stores."""
