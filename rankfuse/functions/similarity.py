"""Distances of vector slices and the grades made from them, as Catalyst expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SCALE = 1_000_000


def _pairs(vector: Column, query: list[float], start: int, stop: int) -> Column:
    part = F.transform(F.slice(vector, start + 1, stop - start), lambda x: x.cast("double"))
    return F.zip_with(part, F.array(*(F.lit(float(q)) for q in query[start:stop])), lambda a, b: F.struct(a.alias("a"), b.alias("b")))


def _fold(pairs: Column, term) -> Column:
    return F.aggregate(pairs, F.lit(0.0), lambda acc, p: acc + term(p["a"], p["b"]))


def l2(vector: Column, query: list[float], start: int, stop: int) -> Column:
    return F.sqrt(_fold(_pairs(vector, query, start, stop), lambda a, b: (a - b) * (a - b)))


def l1(vector: Column, query: list[float], start: int, stop: int) -> Column:
    return _fold(_pairs(vector, query, start, stop), lambda a, b: F.abs(a - b))


def dot(vector: Column, query: list[float], start: int, stop: int) -> Column:
    return _fold(_pairs(vector, query, start, stop), lambda a, b: a * b)


def maximum(vector: Column, query: list[float], start: int, stop: int) -> Column:
    return F.aggregate(_pairs(vector, query, start, stop), F.lit(0.0), lambda acc, p: F.greatest(acc, F.abs(p["a"] - p["b"])))


def cosine(vector: Column, query: list[float], start: int, stop: int) -> Column:
    norm = sum(float(q) ** 2 for q in query[start:stop]) ** 0.5
    own = F.sqrt(F.aggregate(F.transform(F.slice(vector, start + 1, stop - start), lambda x: x.cast("double")), F.lit(0.0), lambda a, x: a + x * x))
    return F.when((own > 0) & F.lit(norm > 0), dot(vector, query, start, stop) / (own * F.lit(norm))).otherwise(0.0)


def inverse(distance: Column) -> Column:
    """Grade 1 / (1 + distance) in fixed point."""
    return F.floor(F.lit(float(SCALE)) / (F.lit(1.0) + distance) + F.lit(0.5)).cast("bigint")


def linear(distance: Column, largest: float) -> Column:
    return F.floor(F.lit(float(SCALE)) * F.greatest(F.lit(0.0), F.lit(1.0) - distance / F.lit(largest)) + F.lit(0.5)).cast("bigint")


def exponential(distance: Column, rate: float = 1.0) -> Column:
    return F.floor(F.lit(float(SCALE)) * F.exp(-distance * F.lit(rate)) + F.lit(0.5)).cast("bigint")
