"""Row-at-a-time operators over many query groups at once, with their counts.

Each group of the input (one query) runs inside one task; groups run in
parallel.  Groups are meant to be small: this tier exists for exact counts and for
the incremental interface, the bulk tier for size.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import counted
from . import cursor as C
from ..sources.ranked import SCALE
from .bulk import tagged

METRICS = "op string, m int, k int, p string, accesses bigint, pages bigint, random_accesses bigint, max_buffer bigint, depths array<bigint>, edges array<bigint>"
PAGE_ROWS = 100
#: Rows of a list that go into one packed row.
PACK_ROWS = 1 << 17
PIPELINED = ("range", "best_first", "best_first_pipeline")
#: Operators and options whose counts over packed lists ``counted`` gives, for all first lists of a sequence at once.
COUNTED = {"range": {"ranges": "frozen", "ties": "any", "unresolved": "resolve"}, "best_first_pipeline": {}, "multiway": {}}


def _sources(group: pa.Table, m: int) -> list[C.Source]:
    rows: list[list] = [[] for _ in range(m)]
    for key, grade, i in zip(group["key"].to_pylist(), group["grade"].to_pylist(), group["input"].to_pylist(), strict=True):
        rows[i].append((key, grade))
    return [C.Source(r) for r in rows]


def over_lists(inputs: Sequence[DataFrame], run: Callable[[list[C.Source]], list[tuple]], schema: str) -> DataFrame:
    """Run a function of the lists of one query in one task; rows as tuples of ``schema``."""
    m = len(inputs)
    from pyspark.sql.types import StructType

    arrow = _arrow_schema(StructType.fromDDL(schema))

    def apply(group: pa.Table) -> pa.Table:
        rows = run(_sources(group, m))
        return pa.Table.from_pylist([dict(zip(arrow.names, r, strict=True)) for r in rows], schema=arrow)

    return tagged(inputs).withColumn("q", F.lit(0)).groupBy("q").applyInArrow(apply, schema)


def over_queries(lists: DataFrame, m: int, run: Callable[[list[C.Source]], list[tuple]], schema: str) -> DataFrame:
    """The same for many queries: ``lists`` has (query_id, input, key, grade); ``query_id`` leads each result row."""
    from pyspark.sql.types import StructType

    full = f"query_id bigint, {schema}"
    arrow = _arrow_schema(StructType.fromDDL(full))

    def apply(group: pa.Table) -> pa.Table:
        q = group["query_id"][0].as_py()
        return pa.Table.from_pylist([dict(zip(arrow.names, (q, *r), strict=True)) for r in run(_sources(group, m))], schema=arrow)

    return lists.groupBy("query_id").applyInArrow(apply, full)


_PACKED = pa.schema([("input", pa.int32()), ("keys", pa.binary()), ("grades", pa.binary())])


def packed(inputs: Sequence[DataFrame] | DataFrame) -> DataFrame:
    """The lists (integer keys and grades), one by one or as one (key, grade, input), as few rows (input, keys, grades) of packed columns."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for batch in chain(batches, [None]):
            if held and (batch is None or sum(b.num_rows for b in held) > PACK_ROWS):
                i, key, grade = (np.concatenate([np.asarray(b.column(c)) for b in held]) for c in range(3))
                for x in np.unique(i):
                    yield pa.RecordBatch.from_arrays([pa.array([x], pa.int32()), *(pa.array([v[i == x].tobytes()], pa.binary()) for v in (key, grade))], schema=_PACKED)
                held = []
            if batch is not None and batch.num_rows:
                held.append(batch)

    rows = (inputs if isinstance(inputs, DataFrame) else tagged(inputs)).select(F.col("input").cast("int").alias("input"), F.col("key").cast("bigint").alias("key"), F.col("grade").cast("bigint").alias("grade"))
    return rows.mapInArrow(pack, "input int, keys binary, grades binary")


def normalised(grades: np.ndarray) -> np.ndarray:
    """``normalise`` for the grades of a whole list."""
    top = int(grades.max(initial=0))
    if top <= 0:
        return grades
    size = np.abs(grades)
    if int(size.max()) > np.iinfo(np.int64).max // SCALE:
        size = size.astype(object)
    return (np.sign(grades) * (size * SCALE // top)).astype(np.int64)


def over_runs(inputs: Sequence[DataFrame] | DataFrame, runs: Sequence[tuple[Sequence[int], Callable[[list[C.Source]], list[tuple]]]], schema: str, norm: bool = False) -> DataFrame:
    """Functions of lists (see ``packed``; normalised first if so asked), given as (places of the lists it uses, function), each in a task of its own that gets these lists only."""
    from pyspark.sql.types import StructType

    arrow = _arrow_schema(StructType.fromDDL(schema))

    def apply(group: pa.Table) -> pa.Table:
        which, run = runs[run_of[group["run"][0].as_py()]]
        i = np.asarray(group["input"])
        held = {}
        for x in set(which):
            keys, grades = (np.concatenate([np.frombuffer(group[c][int(j)].as_buffer(), np.int64) for j in np.flatnonzero(i == x)] or [np.zeros(0, np.int64)]) for c in ("keys", "grades"))
            held[x] = C.Columns(keys, normalised(grades) if norm else grades)
        rows = run([C.Source(held[x]) for x in which])
        return pa.Table.from_pylist([dict(zip(arrow.names, r, strict=True)) for r in rows], schema=arrow)

    lists = packed(inputs)
    spark, m = lists.sparkSession, len(runs)
    # a number for each run that hashes to a partition of its own
    numbers = {r["part"]: r["id"] for r in spark.range(32 * m).select(F.col("id").cast("int").alias("id"), F.pmod(F.hash(F.col("id").cast("int")), F.lit(m)).alias("part")).collect()}
    names = numbers.values() if len(numbers) == m else range(m)
    run_of = dict(zip(names, range(m), strict=True))
    uses = [(name, x) for name, n in run_of.items() for x in sorted(set(runs[n][0]))]
    spread = spark.createDataFrame(uses, "run int, input int")
    return lists.join(F.broadcast(spread), "input").repartition(m, "run").groupBy("run").applyInArrow(apply, schema)


def _arrow_schema(struct) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(struct)


def pages(depths: Sequence[int], page_rows: int = PAGE_ROWS) -> int:
    return sum(-(-d // page_rows) for d in depths)


def ranked_rows(items: Sequence[C.Item]) -> list[tuple]:
    return [(j, i.key, int(i.worst), int(i.best)) for j, i in enumerate(items, 1)]


def metric(op: str, m: int, k: int, p: str, depths: Sequence[int], buffers: Sequence[int], random: int = 0, edges: Sequence[int] = ()) -> tuple:
    return (op, m, k, p, sum(depths), pages(depths), random, max([*buffers, 0]), list(depths), list(edges))


def measure(op: str, k: int, p: int | str | Sequence[int] = 1, **how) -> Callable[[list[C.Source]], list[tuple]]:
    """One row of METRICS for an operator: ``range``, ``best_first``, ``best_first_pipeline``, ``multiway``, ``complete``, ``ta``, ``fa``, ``ca``."""
    return measures(op, [k], p, **how)


def measures(op: str, ks: Sequence[int], p: int | str | Sequence[int] = 1, **how) -> Callable[[list[C.Source]], list[tuple]]:
    """A row of METRICS for each k.  The first answers of a pipelined operator to a larger k are those to a smaller one, so it runs once and is read off at each k."""

    def run(sources: list[C.Source]) -> list[tuple]:
        m = len(sources)
        known = _counted(op, [(m, ks)], p, how, sources)
        if known is not None:
            return known
        out: list[tuple] = []
        if op not in PIPELINED:
            for k in ks:
                x = [C.Source(s.rows) for s in sources]
                if op in ("multiway", "complete"):
                    j = C.MultiWay(x, need="complete" if op == "complete" else "any", **how)
                    j.top(k)
                    out.append(metric(op, m, k, "", j.accesses(), [j.max_buffer]))
                else:
                    call = {"ta": C.threshold_algorithm, "fa": C.first_algorithm, "ca": C.combined_algorithm}[op]
                    _, depths, random = call(x, k, **how)
                    out.append(metric(op, m, k, "", depths, [], random))
            return out
        if op == "range":
            j = C.pipeline(sources, p=p, **how)
        else:
            j = C.BestFirst(sources, **{"pass_over": True} | how) if op == "best_first" else C.best_first_pipeline(sources, **how)
        got, name = 0, op
        for k in sorted(ks):
            try:
                got += len(C.stop_after(j, k - got))
            except C.SearchLimit:
                name = f"{op} (not ended)"
            out.append(metric(name, m, k, str(p) if op == "range" else "", j.accesses(), j.buffers(), edges=j.edges() if op == "range" else ()))
        return out

    return run


def shared(op: str, wanted: Sequence[tuple[int, Sequence[int]]], p: int | str | Sequence[int] = 1, **how) -> Callable[[list[C.Source]], list[tuple]]:
    """A row of METRICS for each (number m of first lists, ks) of ``wanted`` and each k; packed lists are run through once."""

    def run(sources: list[C.Source]) -> list[tuple]:
        known = _counted(op, wanted, p, how, sources)
        if known is not None:
            return known
        return [row for m, ks in wanted for row in measures(op, ks, p, **how)([C.Source(s.rows) for s in sources[:m]])]

    return run


def _counted(op: str, wanted: Sequence[tuple[int, Sequence[int]]], p: int | str | Sequence[int], how: dict, sources: list[C.Source]) -> list[tuple] | None:
    """The rows of ``shared``, or None where the operators have to be run row by row."""
    if COUNTED.get(op) != how or not all(isinstance(s.rows, C.Columns) for s in sources):
        return None
    x = counted.Numbered([s.rows.columns() for s in sources])
    if not x.unique():
        return None
    out: list[tuple] = []
    if op == "multiway":
        for m, ks in wanted:
            got = counted.multiway(x, m, ks)
            out += [metric(op, m, k, "", got[k][0], [got[k][1]]) for k in ks]
        return out
    stages = len(sources) - 1
    factors = list(range(1, stages + 1)) if p == "by_stage" else [p] * stages if isinstance(p, int) else list(p)
    every = counted.pipelines(op, x, {m for m, _ in wanted}, sorted({k for _, ks in wanted for k in ks}), factors)
    for m, ks in wanted:
        for k in sorted(ks):
            depths, buffers, edges = every[m, k]
            out.append(metric(op, m, k, str(p) if op == "range" else "", depths, buffers, edges=edges if op == "range" else ()))
    return out
