"""Ranked inputs as DataFrames (key, grade) and the banded store that keeps them in order.

A ranked input isn't sorted at query time: everything the operators need of its
order is a grade cut-off, ``grade >= cut``, which prunes row groups and whole
bands of a store that was sorted once when written.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

SCALE = 1_000_000


def from_expr(df: DataFrame, key: str | Column, grade: str | Column) -> DataFrame:
    as_col = lambda x: F.expr(x) if isinstance(x, str) else x
    return df.select(as_col(key).alias("key"), as_col(grade).alias("grade"))


def normalise(ranked: DataFrame) -> DataFrame:
    """Grades as millionths of the list's largest grade, in integer arithmetic; a list of zeros stays as it is."""
    top = ranked.agg(F.max("grade").alias("top"))  # one row
    return ranked.crossJoin(F.broadcast(top)).select("key", F.expr(f"CASE WHEN top > 0 THEN CAST(grade AS DECIMAL(38,0)) * {SCALE} div top ELSE grade END").cast("bigint").alias("grade"))


def validate(ranked: DataFrame, unique: bool = True, floor: int = 0) -> DataFrame:
    """The input itself, or ValueError: null keys or grades, grades below the floor or not finite, repeated keys."""
    bad = F.col("key").isNull() | F.col("grade").isNull() | (F.col("grade") < floor) | F.isnan(F.col("grade").cast("double"))
    wrong, rows = ranked.agg(F.count_if(bad), F.count(F.lit(1))).first()
    if wrong:
        raise ValueError(f"{wrong} rows have a null key, or a grade that is null, not a number or below {floor}")
    if unique and ranked.groupBy("key").count().where("count > 1").limit(1).count():
        raise ValueError("a key occurs more than once; only best-first joins take such inputs")
    return ranked


def with_rank(ranked: DataFrame, partitions: int | None = None) -> DataFrame:
    """Dense rank 1..n by (grade desc, key) without a window over one partition.

    Range partitioning puts the list in order across partitions, each is sorted
    by itself, and the counts of earlier partitions (a few numbers) are added.
    """
    spark = ranked.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    parts = written(ranked.repartitionByRange(n, F.col("grade").desc(), F.col("key")).select("key", "grade", F.spark_partition_id().alias("part")))
    counts = parts.groupBy("part").count()
    before = counts.alias("a").join(counts.alias("b"), F.expr("b.part < a.part"), "left").groupBy("a.part").agg(F.coalesce(F.sum("b.count"), F.lit(0)).alias("before"))
    local = F.row_number().over(W.partitionBy("part").orderBy(F.col("grade").desc(), "key"))
    return parts.withColumn("local", local).join(F.broadcast(before), "part").select("key", "grade", (F.col("before") + F.col("local")).cast("bigint").alias("rank"))


def cuts(inputs: list[DataFrame], shares: list[float], accuracy: int = 10_000) -> tuple[list[list[float]], list[int]]:
    """For each input the grades above which about these shares of it lie, and its row count; one job for all inputs."""
    tagged = None
    for i, x in enumerate(inputs):
        part = x.select(F.lit(i).alias("input"), F.col("grade"))
        tagged = part if tagged is None else tagged.unionByName(part)
    asked = [max(0.0, 1.0 - s) for s in shares]
    rows = {r["input"]: r for r in tagged.groupBy("input").agg(F.percentile_approx("grade", asked, accuracy).alias("cut"), F.count(F.lit(1)).alias("n")).collect()}  # one row per input
    return [list(rows[i]["cut"]) if i in rows else [0] * len(shares) for i in range(len(inputs))], [rows[i]["n"] if i in rows else 0 for i in range(len(inputs))]


def write_banded(ranked: DataFrame, path: str, bands: int = 16) -> None:
    """Store an input in bands of about equal size, best first, sorted by grade within files.

    Bands are directories, so a cut-off prunes them before any file is opened;
    inside a band, row groups are pruned by their grade statistics.
    """
    [edges], _ = cuts([ranked], [i / bands for i in range(1, bands)])
    edges = sorted(set(edges), reverse=True)
    band = F.lit(len(edges))
    for i in reversed(range(len(edges))):
        band = F.when(F.col("grade") >= F.lit(edges[i]), i).otherwise(band)
    ranked.withColumn("band", band).repartitionByRange(F.col("band"), F.col("grade").desc()).sortWithinPartitions("band", F.col("grade").desc(), "key").write.mode("overwrite").partitionBy("band").parquet(path)


def read_banded(spark: SparkSession, path: str, at_least: float | None = None, bands: list[int] | None = None) -> DataFrame:
    df = spark.read.parquet(path)
    if bands is not None:
        df = df.where(F.col("band").isin(bands))
    if at_least is not None:
        df = df.where(F.col("grade") >= F.lit(at_least))
    return df.select("key", "grade")


_own: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """Folder that all executors see, from ``spark.checkpoint.dir``; one of our own where it is unset."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if not _own:
        _own.append("file://" + tempfile.mkdtemp(prefix="rankfuse-"))
    return _own[0]


def written(df: DataFrame, name: str = "state") -> DataFrame:
    """A table in the shared folder in place of ``df``; cuts the lineage between rounds."""
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
