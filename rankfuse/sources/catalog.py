"""Ranked inputs on the given tables, with the SQL that defines each.

A list is an aggregate per key.  Lists of one family are normalised to millionths of
their largest grade where they are added up.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import similarity as S
from .ranked import normalise


@dataclass(frozen=True)
class Spec:
    """One list: ``grade`` is an aggregate (or a plain expression if not ``grouped``) that both engines read; ``other`` is its DuckDB form where that differs."""

    table: str
    key: str
    grade: str
    where: str = ""
    grouped: bool = True
    other: str = ""
    other_where: str = ""


def _cents(x: str) -> str:
    return f"CAST(round({x} * 100) AS BIGINT)"


def _sum(x: str) -> str:
    return f"CAST(sum({x}) AS BIGINT)"


_EVENTS = ("signup", "purchase", "view", "click", "error")
_DAY = "ts >= TIMESTAMP '{0} 00:00:00' AND ts < TIMESTAMP '{1} 00:00:00'"
KEYWORDS = ("the", "and", "that")


def _words(word: str, engine: str) -> str:
    text = f"' ' || regexp_replace(lower(text), '[^a-zà-ÿ]+', '  '{', ' + chr(39) + 'g' + chr(39) if engine == 'duckdb' else ''}) || ' '"
    return f"CAST((length({text}) - length(replace({text}, ' {word} ', ''))) / {len(word) + 2} AS BIGINT)"


SPECS: dict[str, list[Spec]] = {
    "part": [
        Spec("lineitem", "l_partkey", _sum(_cents("l_extendedprice"))),
        Spec("lineitem", "l_partkey", "count(*)"),
        Spec("lineitem", "l_partkey", _sum("CAST(l_quantity AS BIGINT)")),
        Spec("lineitem", "l_partkey", _sum("CAST(round(l_quantity * l_discount * 100) AS BIGINT)")),
        Spec("part", "p_partkey", _cents("p_retailprice"), grouped=False),
        Spec("lineitem", "l_partkey", "count(DISTINCT l_suppkey)"),
    ],
    "customer": [
        Spec("orders", "o_custkey", "count(*)"),
        Spec("orders", "o_custkey", _sum(_cents("o_totalprice"))),
        Spec("orders", "o_custkey", f"max({_cents('o_totalprice')})"),
        Spec("customer", "c_custkey", f"{_cents('c_acctbal')} + 100000", grouped=False),
        Spec("orders", "o_custkey", "CAST(datediff(CAST(max(o_orderdate) AS DATE), DATE '1990-01-01') AS BIGINT)", other="date_diff('day', DATE '1990-01-01', CAST(max(o_orderdate) AS DATE))"),
        Spec("orders", "o_custkey", "CAST(sum(CASE WHEN o_orderpriority = '1-URGENT' THEN 1 ELSE 0 END) AS BIGINT)"),
    ],
    "supplier": [
        Spec("lineitem", "l_suppkey", _sum(_cents("l_extendedprice"))),
        Spec("lineitem", "l_suppkey", "count(*)"),
        Spec("lineitem", "l_suppkey", _sum("CAST(round(l_quantity * l_discount * 100) AS BIGINT)")),
    ],
    "user": [Spec("events", "user_id", _sum("CAST(round(abs(value) * 100) AS BIGINT)"), f"event_type = '{e}'") for e in _EVENTS],
    "page": [
        Spec("pages", "page_id", "CAST(length(html) AS BIGINT)", grouped=False),
        Spec("pages", "page_id", "CAST((length(html) - length(replace(html, '<a ', ''))) / 3 AS BIGINT)", grouped=False, other="CAST((length(html) - length(replace(html, '<a ', ''))) // 3 AS BIGINT)"),
        Spec("pages", "page_id", "CAST((length(html) - length(replace(html, '<p>', ''))) / 3 AS BIGINT)", grouped=False, other="CAST((length(html) - length(replace(html, '<p>', ''))) // 3 AS BIGINT)"),
    ],
    "conversation": [
        Spec("conversations", "conv_id", "count(*)"),
        Spec("conversations", "conv_id", "CAST(sum(length(text)) AS BIGINT)"),
        Spec("conversations", "conv_id", "CAST(sum(CASE WHEN role = 'user' THEN length(text) ELSE 0 END) * 1000 div greatest(sum(length(text)), 1) AS BIGINT)", other="CAST(sum(CASE WHEN role = 'user' THEN length(text) ELSE 0 END) * 1000 // greatest(sum(length(text)), 1) AS BIGINT)"),
    ],
    "keyword": [Spec("documents", "doc_id", _words(w, "spark").replace(") / ", ") div "), grouped=False, where=f"{_words(w, 'spark').replace(') / ', ') div ')} > 0", other=_words(w, "duckdb").replace(") / ", ") // "), other_where=f"{_words(w, 'duckdb').replace(') / ', ') // ')} > 0") for w in KEYWORDS],
}
for _i in (1, 2):
    SPECS["page"][_i] = Spec("pages", "page_id", SPECS["page"][_i].grade.replace(") / 3", ") div 3"), grouped=False, other=SPECS["page"][_i].other)

#: Slices of the 64 dimensions and the measure of each feature.
FEATURES = [("l2", 0, 32), ("l2", 32, 48), ("l2", 48, 57), ("l2", 57, 64), ("l1", 0, 64), ("cosine", 0, 64)]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ranked(spark: SparkSession, sf_dir: str, family: str, i: int, norm: bool = True, where: str = "") -> DataFrame:
    """List ``i`` (from 1) of a family as (key, grade)."""
    s = SPECS[family][i - 1]
    df = table(spark, sf_dir, s.table)
    for condition in (s.where, where):
        if condition:
            df = df.where(condition)
    if s.grouped:
        out = df.groupBy(F.col(s.key).alias("key")).agg(F.expr(s.grade).alias("grade"))
    else:
        out = df.select(F.col(s.key).alias("key"), F.expr(s.grade).alias("grade"))
    return normalise(out) if norm else out


def lists(spark: SparkSession, sf_dir: str, family: str, which: list[int] | int, norm: bool = True, where: str = "") -> list[DataFrame]:
    if isinstance(which, int):
        which = list(range(1, which + 1))
    return [ranked(spark, sf_dir, family, i, norm, where) for i in which]


def together(spark: SparkSession, sf_dir: str, family: str, m: int) -> DataFrame:
    """The first m lists of a family as one (key, grade, input), not normalised; lists of one table and key take one pass over it.

    What is counted once a key is brought together by key in a pass of its own: pairs that hardly repeat aren't aggregated before they are moved.
    """
    if family == "feature":
        wide = [(x, {i: F.col("grade")}) for i, x in enumerate(features(spark, sf_dir, m))]
    else:
        passes: dict[tuple, list[int]] = {}
        for i, s in enumerate(SPECS[family][:m]):
            passes.setdefault((s.table, s.key, s.where, s.grouped, "DISTINCT" in s.grade), []).append(i)
        wide = []
        for (name, key, where, grouped, distinct), which in passes.items():
            df = table(spark, sf_dir, name)
            df = df.where(where) if where else df
            df = df.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), F.col(key)) if distinct else df
            grades = {i: F.expr(SPECS[family][i].grade) for i in which}
            if grouped:
                df = df.groupBy(F.col(key).alias("key")).agg(*(g.alias(f"g{i}") for i, g in grades.items()))
                grades = {i: F.col(f"g{i}") for i in which}
            else:
                df = df.withColumn("key", F.col(key))
            wide.append((df, grades))
    rows = [df.select("key", F.explode(F.array(*(F.struct(g.cast("bigint").alias("grade"), F.lit(i).alias("input")) for i, g in grades.items()))).alias("x")).select("key", "x.grade", "x.input") for df, grades in wide]
    return reduce(DataFrame.unionByName, rows)


def query_vector(spark: SparkSession, sf_dir: str, vec_id: int = 0) -> list[float]:
    return list(table(spark, sf_dir, "embeddings").where(F.col("vec_id") == vec_id).select("embedding").first()[0])


def feature(spark: SparkSession, sf_dir: str, i: int, query: list[float]) -> DataFrame:
    """Similarity list of feature ``i`` (from 1) to a query vector."""
    kind, a, b = FEATURES[i - 1]
    v = F.col("embedding")
    grade = S.inverse(S.l2(v, query, a, b)) if kind == "l2" else S.inverse(S.l1(v, query, a, b)) if kind == "l1" else F.floor((S.dot(v, query, a, b) + F.lit(1.0)) * F.lit(500000.0) + F.lit(0.5)).cast("bigint")
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("key"), grade.alias("grade"))


def features(spark: SparkSession, sf_dir: str, m: int, vec_id: int = 0) -> list[DataFrame]:
    q = query_vector(spark, sf_dir, vec_id)
    return [feature(spark, sf_dir, i, q) for i in range(1, m + 1)]


# SQL of the same lists ----------------------------------------------------


def list_sql(family: str, i: int, norm: bool = True, where: str = "") -> str:
    if family == "feature":
        return feature_sql(i)
    s = SPECS[family][i - 1]
    conditions = [c for c in (s.other_where or s.where, where) if c]
    sql = f"SELECT {s.key} AS key, {s.other or s.grade} AS grade FROM {s.table}" + (" WHERE " + " AND ".join(conditions) if conditions else "") + (f" GROUP BY {s.key}" if s.grouped else "")
    if norm:
        sql = f"SELECT key, CAST(CASE WHEN max(grade) OVER () > 0 THEN CAST(grade AS HUGEINT) * 1000000 // max(grade) OVER () ELSE grade END AS BIGINT) AS grade FROM ({sql})"
    return sql


def feature_sql(i: int, vec_id: int = 0) -> str:
    kind, a, b = FEATURES[i - 1]
    pair = f"list_zip(CAST(e.embedding[{a + 1}:{b}] AS DOUBLE[]), CAST(q.embedding[{a + 1}:{b}] AS DOUBLE[]))"
    term = {"l2": "(p[1] - p[2]) * (p[1] - p[2])", "l1": "abs(p[1] - p[2])", "cosine": "p[1] * p[2]"}[kind]
    total = f"list_reduce(list_prepend(0.0::DOUBLE, list_transform({pair}, lambda p: {term})), lambda x, y: x + y)"
    grade = {"l2": f"floor(1000000.0 / (1.0 + sqrt({total})) + 0.5)", "l1": f"floor(1000000.0 / (1.0 + {total}) + 0.5)", "cosine": f"floor(({total} + 1.0) * 500000.0 + 0.5)"}[kind]
    return f"SELECT e.vec_id AS key, CAST({grade} AS BIGINT) AS grade FROM embeddings e, (SELECT embedding FROM embeddings WHERE vec_id = {vec_id}) q"


def score_sql(sources: list[str], combine: str = "sum", match: str = "outer", weights: list[int] | None = None) -> str:
    """(key, score) of every object."""
    m = len(sources)
    union = " UNION ALL ".join(f"SELECT key, grade, {i} AS i FROM ({s})" for i, s in enumerate(sources))
    g = [f"coalesce(max(grade) FILTER (i = {i}), 0)" for i in range(m)]
    expr = {"sum": " + ".join(g), "min": f"least({', '.join(g)})", "max": f"greatest({', '.join(g)})", "product": " * ".join(g), "avg": f"({' + '.join(g)}) // {m}"}.get(combine) or " + ".join(f"{w} * {x}" for w, x in zip(weights or [1] * m, g, strict=True))
    return f"SELECT key, CAST({expr} AS BIGINT) AS score FROM ({union}) GROUP BY key" + (f" HAVING count(*) = {m}" if match == "inner" else "")


def topk_sql(sources: list[str], k: int, combine: str = "sum", match: str = "outer", weights: list[int] | None = None) -> str:
    return f"SELECT row_number() OVER (ORDER BY score DESC, key) AS rank_out, key, score FROM ({score_sql(sources, combine, match, weights)}) ORDER BY score DESC, key LIMIT {k}"


def family_sql(family: str, which: list[int] | int, k: int, combine: str = "sum", match: str = "outer", weights: list[int] | None = None, norm: bool = True, where: str = "") -> str:
    if isinstance(which, int):
        which = list(range(1, which + 1))
    return topk_sql([list_sql(family, i, norm, where) for i in which], k, combine, match, weights)
