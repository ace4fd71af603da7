"""Rank plans: a small tree of ranked operators, its rewrites and the choice of an algorithm."""
