"""Best-first joins in bulk, under any join condition.

Inputs are thought of as cut into bands by grade, the first of a few objects and
each further one as large as all before it.  A cell, one band of each input, bounds
the score of its combinations by its bands' best grades.  Cells are taken best
first in growing waves, a cell being listed only once a better neighbour was
taken; a wave is one Spark join restricted to its cells by cut-offs on the grades,
and only its k best combinations reach the driver.  The search ends when the k-th
score beats every cell not yet taken.  Inputs are read where they lie.
"""

from __future__ import annotations

import heapq
from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

FIRST_BAND = 4  # objects per answer in the first band
FIRST_WAVE = 4
MOST_BANDS = 24


def band_edges(inputs: Sequence[DataFrame], grades: Sequence[str], k: int) -> list[list[float]]:
    """For each input its best grade and the lower edges of its bands but the last, in one job."""
    shares = [2.0**-j for j in range(MOST_BANDS, 0, -1)]
    tagged = reduce(DataFrame.unionByName, [x.select(F.lit(i).alias("input"), F.col(g).alias("grade")) for i, (x, g) in enumerate(zip(inputs, grades, strict=True))])
    rows = tagged.where(F.col("grade").isNotNull()).groupBy("input").agg(F.percentile_approx("grade", [1 - s for s in shares], 10_000).alias("cut"), F.max("grade").alias("top"), F.count(F.lit(1)).alias("n")).collect()  # a row per input
    out: list[list[float]] = [[] for _ in inputs]
    for r in rows:
        cut = [c for s, c in zip(shares, r["cut"], strict=True) if s * r["n"] >= FIRST_BAND * k]
        out[r["input"]] = [r["top"], *sorted(set(cut) - {r["top"]}, reverse=True)]
    return out


def best_first_join(inputs: Sequence[DataFrame], grades: Sequence[str], keys: Sequence[Sequence[str]], on: Sequence[Column] | Column, k: int, report: dict | None = None) -> DataFrame:
    """Exact top k combinations by the sum of grades: key columns, ``score`` and ``rank_out``.

    ``inputs`` have disjoint column names; ``on`` is one condition over all of them, or
    one per further input (it may use the columns of the inputs before).  Ties go
    by the key columns in order, nulls first.  Rows with a null grade take no part.
    """
    conditions = list(on) if isinstance(on, (list, tuple)) else [F.lit(True)] * (len(inputs) - 2) + [on]
    spark = inputs[0].sparkSession
    edges = band_edges(inputs, grades, k)  # bands of input i: [edges[1], top], [edges[2], edges[1]), ..., below the last edge
    names = [c for part in keys for c in part]
    score = reduce(lambda a, b: a + b, [F.col(g) for g in grades])
    m = len(inputs)
    bound = lambda cell: -sum(edges[i][b] for i, b in enumerate(cell))
    cells = [(bound((0,) * m), (0,) * m)] if all(edges) else []
    listed = {c for _, c in cells}
    found: list[tuple] = []
    wave, waves, taken = FIRST_WAVE, 0, 0
    schema = None
    order = lambda r: (-r[0], *((v is not None, v) for v in r[1:]))

    def band(i: int) -> Column:
        out = F.lit(len(edges[i]) - 1)
        for j in range(len(edges[i]) - 1, 0, -1):
            out = F.when(F.col(grades[i]) >= F.lit(edges[i][j]), j - 1).otherwise(out)
        return out

    while cells and (len(found) < k or -cells[0][0] >= found[k - 1][0]):
        now = []
        while cells and len(now) < wave:
            cell = heapq.heappop(cells)[1]
            now.append(cell)
            for i in range(m):
                further = (*cell[:i], cell[i] + 1, *cell[i + 1 :])
                if further[i] < len(edges[i]) and further not in listed:
                    listed.add(further)
                    heapq.heappush(cells, (bound(further), further))
        wave, waves, taken = wave * 3, waves + 1, taken + len(now)
        parts = []
        for i, x in enumerate(inputs):
            lowest = max(c[i] for c in now)
            x = x.where(F.col(grades[i]).isNotNull() if lowest == len(edges[i]) - 1 else F.col(grades[i]) >= F.lit(edges[i][lowest + 1]))
            parts.append(x.withColumn(f"band_{i}", band(i)))
        joined = parts[0]
        for x, condition in zip(parts[1:], conditions, strict=True):
            joined = joined.join(x, condition)
        chosen = spark.createDataFrame(now, ", ".join(f"band_{i} int" for i in range(m)))
        joined = joined.join(F.broadcast(chosen), [f"band_{i}" for i in range(m)], "left_semi")  # the driver made the list
        if len(found) >= k:
            joined = joined.where(score >= F.lit(found[k - 1][0]))
        top = joined.select(score.alias("score"), *names).orderBy(F.col("score").desc(), *names).limit(k)
        schema = top.schema
        found = sorted([*found, *(tuple(r) for r in top.collect())], key=order)[:k]
    if report is not None:
        report |= {"waves": waves, "cells": taken, "listed": len(listed)}
    if schema is None:
        schema = reduce(DataFrame.crossJoin, inputs).select(score.alias("score"), *names).schema
    out = spark.createDataFrame(found, schema)
    from pyspark.sql import Window as W

    return out.select(F.row_number().over(W.orderBy(F.col("score").desc(), *names)).cast("bigint").alias("rank_out"), *names, "score")


def plain_join_topk(inputs: Sequence[DataFrame], grades: Sequence[str], keys: Sequence[Sequence[str]], on: Sequence[Column] | Column, k: int) -> DataFrame:
    """What Spark does unaided: the whole join, then the k best."""
    conditions = list(on) if isinstance(on, (list, tuple)) else [F.lit(True)] * (len(inputs) - 2) + [on]
    joined = inputs[0]
    for x, condition in zip(inputs[1:], conditions, strict=True):
        joined = joined.join(x, condition)
    names = [c for part in keys for c in part]
    score = reduce(lambda a, b: a + b, [F.col(g) for g in grades])
    from pyspark.sql import Window as W

    top = joined.select(score.alias("score"), *names).orderBy(F.col("score").desc(), *names).limit(k)
    return top.select(F.row_number().over(W.orderBy(F.col("score").desc(), *names)).cast("bigint").alias("rank_out"), *names, "score")
