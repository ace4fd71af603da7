"""Joins that the ranked workloads need beyond equality: as-of, interval and range joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, by: str, ts: str, left_id: str, right_id: str) -> DataFrame:
    """(left_id, right_id): for each left row the last right row of the same ``by`` at or before its time, null if none.

    One shuffle by ``by`` and a running last value over the union of both sides;
    of right rows at one time the largest id counts.
    """
    both = left.select(by, ts, F.lit(1).alias("side"), F.col(left_id).alias("left_id"), F.lit(None).cast(right.schema[right_id].dataType).alias("r")).unionByName(right.select(by, ts, F.lit(0).alias("side"), F.lit(None).cast(left.schema[left_id].dataType).alias("left_id"), F.col(right_id).alias("r")))
    order = W.partitionBy(by).orderBy(ts, "side", "r").rowsBetween(W.unboundedPreceding, 0)
    return both.withColumn("right_id", F.last("r", ignorenulls=True).over(order)).where("side = 1").select("left_id", "right_id")


def interval_join(left: DataFrame, right: DataFrame, by: str, left_ts: str, right_ts: str, seconds: int) -> DataFrame:
    """Pairs of one ``by`` with ``0 <= left_ts - right_ts <= seconds``.

    Times are put into bins of the interval's width; a left row meets its own and the
    previous bin, so the join is an equality on (by, bin) and hot keys spread over bins.
    """
    bin_of = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / F.lit(seconds * 1_000_000))
    a = left.withColumn("bin", F.explode(F.array(bin_of(left_ts), bin_of(left_ts) - 1)))
    b = right.withColumn("bin", bin_of(right_ts)).withColumnRenamed(by, "__by")
    gap = F.unix_micros(F.col(left_ts).cast("timestamp")) - F.unix_micros(F.col(right_ts).cast("timestamp"))
    return a.join(b, (F.col(by) == F.col("__by")) & (a["bin"] == b["bin"]) & gap.between(0, seconds * 1_000_000)).drop("bin", "__by")


def range_join(points: DataFrame, value: str, ranges: DataFrame, low: str, high: str, width: int) -> DataFrame:
    """Points within [low, high] of each range, by equality on bins of ``width``; integer values."""
    p = points.withColumn("bin", F.floor(F.col(value) / F.lit(width)))
    r = ranges.withColumn("bin", F.explode(F.sequence(F.floor(F.col(low) / F.lit(width)), F.floor(F.col(high) / F.lit(width)))))
    return p.join(r, "bin").where(F.col(value).between(F.col(low), F.col(high))).drop("bin")


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """Equi join whose hot left keys are spread over ``salts`` tasks; the right side is repeated as often."""
    a = left.withColumn("__salt", F.pmod(F.xxhash64(*left.columns), F.lit(salts)))
    b = right.withColumn("__salt", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(salts - 1).cast("bigint"))))
    return a.join(b, [key, "__salt"]).drop("__salt")
