"""Small helpers shared by the operators: tables, shared folder, size checks."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: What an operator may send to every worker at once; larger sides are joined by shuffle.
BROADCAST_BYTES = 64 << 20

_own_folder: list[str] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that the cluster names in ``spark.checkpoint.dir``; one of our own only where it is unset and all workers are on this machine."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if not _own_folder:
        _own_folder.append("file://" + tempfile.mkdtemp(prefix="rankfuse-"))
    return _own_folder[0]


def written(df: DataFrame, name: str) -> DataFrame:
    """``df`` as a table in the shared folder: lineage ends here and a lost executor loses nothing."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_to = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete tables made by ``written`` that no later step reads."""
    for df in tables:
        path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df._written_to)
        path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def whole_ids(df: DataFrame, column: str, what: str) -> None:
    """TypeError unless the ids are integers, which results and their pairs carry."""
    kind = dict(df.dtypes)[column]
    if kind not in ("tinyint", "smallint", "int", "bigint", "void"):
        raise TypeError(f"{what} takes integer ids; {column!r} is {kind}")


def keys_side(df: DataFrame, rows: int, row_bytes: int = 16) -> DataFrame:
    """A join side of known row count: broadcast if it fits, else left to a shuffle join."""
    return F.broadcast(df) if rows * row_bytes * 4 <= BROADCAST_BYTES else df.hint("merge")


def only(df: DataFrame, **columns: str) -> DataFrame:
    """Select columns under the operator's own names, so that no other column of the caller can clash."""
    return df.select(*(df[c].alias(name) for name, c in columns.items()))


def block_pairs(large: DataFrame) -> DataFrame:
    """Rows (key, block, ...) of keys too large for one task, each row once for every pair (low, high) of blocks of its key that it belongs to."""
    last = large.groupBy("key").agg(F.max("block").alias("last"))
    spread = large.join(last, "key").withColumn("other", F.explode(F.sequence(F.lit(0), "last"))).drop("last")
    return spread.withColumn("low", F.least("block", "other")).withColumn("high", F.greatest("block", "other")).drop("other")
