"""The table-function form: a ranked join inside a SQL table function.

It shows the limits of that form: nothing is pushed into it, and each partition is
one task.  Use it for many small queries.
"""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf
from pyspark.sql.types import LongType, StructField, StructType

from .cursor import Source, pipeline, stop_after


@udtf(returnType=StructType([StructField(n, LongType()) for n in ("query_id", "rank_out", "key", "score")]))
class RankJoinTable:
    """Input rows (query_id, input, key, grade, k), partitioned by query_id."""

    def __init__(self):
        self.lists: dict[int, list] = {}
        self.query, self.k = None, 10

    def eval(self, row):
        self.query, self.k = row["query_id"], row["k"]
        self.lists.setdefault(row["input"], []).append((row["key"], row["grade"]))

    def terminate(self):
        if len(self.lists) > 1:
            full = [dict(r) for r in self.lists.values()]
            for j, item in enumerate(stop_after(pipeline([Source(r) for _, r in sorted(self.lists.items())]), self.k), 1):
                yield self.query, j, item.key, sum(f.get(item.key, 0) for f in full)


def register(spark: SparkSession) -> None:
    spark.udtf.register("rank_join", RankJoinTable)
