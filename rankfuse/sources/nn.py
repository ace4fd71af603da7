"""Nearest-neighbour lists: exact with pruning, in batches, and approximate."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import similarity as S
from .ranked import written


def with_pivots(df: DataFrame, vector: str, pivots: list[list[float]], start: int, stop: int) -> DataFrame:
    """Distances to a few pivots as columns; made once when the vectors are stored."""
    return df.select("*", *(S.l2(F.col(vector), p, start, stop).alias(f"pivot_{i}") for i, p in enumerate(pivots)))


def nearest_pruned(df: DataFrame, key: str, vector: str, query: list[float], start: int, stop: int, k: int, n_pivots: int = 4) -> DataFrame:
    """Exact k nearest as (rank_out, key, score): the triangle inequality over pivot distances skips far vectors.

    A sample gives an upper bound r of the k-th distance; only vectors with
    ``abs(pivot - query pivot) <= r`` for all pivots can be nearer, and this
    filter on plain columns is pushed into the scan of a stored table.
    """
    pivots = [list(r[0]) for r in df.select(vector).orderBy(F.xxhash64(key)).limit(n_pivots).collect()]
    table = written(with_pivots(df.select(key, vector), vector, pivots, start, stop), "pivots")
    distance = S.l2(F.col(vector), query, start, stop)
    sample = table.orderBy(F.xxhash64(F.col(key), F.lit(1))).limit(max(50 * k, 500)).select(distance.alias("d"))
    bound = sample.orderBy("d").limit(k).agg(F.max("d").alias("r"), F.count(F.lit(1)).alias("n")).first()
    near = table
    if bound["n"] == k:
        for i, p in enumerate(pivots):
            at = sum((float(a) - float(b)) ** 2 for a, b in zip(p[start:stop], query[start:stop], strict=True)) ** 0.5
            near = near.where(F.col(f"pivot_{i}").between(at - bound["r"] - 1e-9, at + bound["r"] + 1e-9))
    scored = near.select(F.col(key).alias("key"), S.inverse(distance).alias("score")).orderBy(F.col("score").desc(), "key").limit(k)
    return scored.select(F.row_number().over(W.orderBy(F.col("score").desc(), "key")).cast("bigint").alias("rank_out"), "key", "score")


def query_batch(df: DataFrame, key: str, vector: str, query_ids: list, slices: list[tuple[int, int]], k: int) -> DataFrame:
    """The k most similar objects of many query objects in one job: (query_id, rank_out, key, score).

    The queries are few and broadcast; partial top k per query and partition
    (window group limit) keeps the shuffle at k rows per query and task.
    """
    queries = df.where(F.col(key).isin(query_ids)).select(F.col(key).alias("query_id"), F.col(vector).alias("q"))

    def grade(a: int, b: int):
        part = lambda c: F.transform(F.slice(F.col(c), a + 1, b - a), lambda x: x.cast("double"))
        square = F.aggregate(F.zip_with(part(vector), part("q"), lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda acc, x: acc + x)
        return S.inverse(F.sqrt(square))

    total = grade(*slices[0])
    for s in slices[1:]:
        total = total + grade(*s)
    scored = df.crossJoin(F.broadcast(queries)).select("query_id", F.col(key).alias("key"), total.alias("score"))
    r = F.row_number().over(W.partitionBy("query_id").orderBy(F.col("score").desc(), "key"))
    return scored.withColumn("rank_out", r.cast("bigint")).where(F.col("rank_out") <= k).select("query_id", "rank_out", "key", "score")


def all_neighbours(df: DataFrame, key: str, vector: str, slices: list[tuple[int, int]], k: int, block: int = 4096) -> DataFrame:
    """The k most similar objects of every object, itself included: (query_id, rank_out, key, score), exact.

    Objects are hashed into blocks and each pair of blocks is one task.  A matrix
    product bounds all scores of the pair; only objects whose bound can reach a
    query's k-th are scored in the order of ``query_batch``.  The k best of each
    query and pair are then ranked.
    """
    n = max(1, -(-df.count() // block))
    rows = df.where(F.col(key).isNotNull() & F.col(vector).isNotNull()).select(F.col(key).alias("key"), F.col(vector).cast("array<double>").alias("v"))
    rows = rows.withColumn("own", F.pmod(F.xxhash64("key"), F.lit(n)).cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    queries = rows.select("key", "v", F.col("own").alias("qb")).withColumn("kb", other)
    objects = rows.select("key", "v", F.col("own").alias("kb")).withColumn("qb", other)
    key_type = dict(rows.dtypes)["key"]

    def best(left: pa.Table, right: pa.Table) -> pa.Table:
        qid, kid = left.column("key").combine_chunks(), right.column("key").combine_chunks()
        if not len(qid) or not len(kid):
            return pa.table({"query_id": qid[:0], "key": kid[:0], "score": pa.array([], pa.int64())})
        q, x = (np.asarray(t.column("v").combine_chunks().flatten()).reshape(t.num_rows, -1) for t in (left, right))
        order = np.argsort(np.asarray(kid), kind="stable")
        x, kid = x[order], kid.take(pa.array(order))
        out_q, out_k, out_s = [], [], []
        for lo in range(0, len(q), 256):
            some = q[lo : lo + 256]
            bound, slack = np.zeros((len(some), len(x))), 0.0
            for a, b in slices:
                u, w = some[:, a:b], x[:, a:b]
                uu, ww = (u * u).sum(1), (w * w).sum(1)
                square = np.maximum(uu[:, None] + ww[None] - 2 * (u @ w.T), 0)
                bound += 1e6 / (1 + np.sqrt(square))
                # rounding of the square is at most so large, of its root at most the root of that
                slack += 0.5 + 1e6 * np.sqrt(8 * (b - a + 4) * np.finfo(float).eps * (uu.max() + ww.max()))
            kth = np.partition(bound, len(x) - k, axis=1)[:, len(x) - k] if len(x) > k else np.full(len(some), -np.inf)
            i, j = np.nonzero(bound >= kth[:, None] - 2 * slack)
            for at in range(0, len(i), 1 << 18):
                r, c = i[at : at + (1 << 18)], j[at : at + (1 << 18)]
                score = np.zeros(len(r), np.int64)
                for a, b in slices:
                    total = np.zeros(len(r))
                    for p in range(a, b):
                        d = x[c, p] - some[r, p]
                        total += d * d
                    score += np.floor(1e6 / (1 + np.sqrt(total)) + 0.5).astype(np.int64)
                out_q.append(r + lo)
                out_k.append(c)
                out_s.append(score)
        r, c, score = np.concatenate(out_q), np.concatenate(out_k), np.concatenate(out_s)
        o = np.lexsort((c, -score, r))
        r, c, score = r[o], c[o], score[o]
        keep = np.arange(len(r)) - np.searchsorted(r, r) < k
        return pa.table({"query_id": qid.take(pa.array(r[keep])), "key": kid.take(pa.array(c[keep])), "score": pa.array(score[keep])})

    pairs = queries.groupBy("qb", "kb").cogroup(objects.groupBy("qb", "kb")).applyInArrow(best, f"query_id {key_type}, key {key_type}, score bigint")
    r = F.row_number().over(W.partitionBy("query_id").orderBy(F.col("score").desc(), "key"))
    return pairs.withColumn("rank_out", r.cast("bigint")).where(F.col("rank_out") <= k).select("query_id", "rank_out", "key", "score")


def approximate(df: DataFrame, key: str, vector: str, query: list[float], k: int, bits: int = 4, tables: int = 12, seed: int = 3) -> DataFrame:
    """Approximate k nearest by random hyperplanes: candidates share the sign pattern of some table; recall is for the caller to measure."""
    import random

    rng = random.Random(seed)
    n = len(query)
    hit = F.lit(False)
    for _ in range(tables):
        same = F.lit(True)
        for _ in range(bits):
            plane = [rng.gauss(0, 1) for _ in range(n)]
            side = sum(a * b for a, b in zip(plane, query, strict=True)) >= 0
            same = same & ((S.dot(F.col(vector), plane, 0, n) >= 0) == F.lit(side))
        hit = hit | same
    scored = df.where(hit).select(F.col(key).alias("key"), S.inverse(S.l2(F.col(vector), query, 0, n)).alias("score")).orderBy(F.col("score").desc(), "key").limit(k)
    return scored.select(F.row_number().over(W.orderBy(F.col("score").desc(), "key")).cast("bigint").alias("rank_out"), "key", "score")
