"""Incremental ranked joins over tables: open, next batch, close.

A join keeps what it has met in a written table and its bottoms as numbers.  Asked
for more objects it first reports what can no longer be beaten; if that isn't
enough it asks its inputs for further objects, reads only these, merges them into
its state and tries again.  An input is a list in order of rank, of which a read
takes the next range of ranks (pruned by row-group statistics), or another join,
which hands on its objects with the range of grades it knows.  So plans of any
shape can be run as they are written, and what every edge has carried is counted.

Steps grow with the depth reached, so a join runs a number of rounds that is
logarithmic in its depth; with ``step=1, growth=0`` it advances object by object,
which gives the counts of the row-at-a-time tier.  With steps that don't grow and
frozen ranges a join keeps what it has met as rows in the driver as long as these are few,
since every step would be a round of jobs otherwise; beyond that it goes on with tables.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Sequence
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.combine import Combine, resolve
from ..sources.ranked import written


#: Objects that one try reports at most; more are reported in several.
MOST = 4096
#: Objects that a join with steady steps keeps in the driver at most, and rows of a list that are fetched for it at once.
HELD = 100_000
FETCHED = 4096


class Listed:
    """A list (key, grade, rank), ranks from 1, read range by range."""

    def __init__(self, rows: DataFrame, floor: float = 0):
        self.rows, self.floor = rows, floor
        self.size = rows.agg(F.max("rank")).first()[0] or 0
        self.done, self.exhausted, self.bottom = 0, self.size == 0, math.inf
        self.reads: list[tuple[int, int]] = []  # ranges of ranks, each read once
        self._held: tuple[int, list] = (0, [])  # rank before the rows fetched last, and these

    def _advance(self, n: int) -> tuple[int, int]:
        low, high = self.done, min(self.done + n, self.size)
        self.exhausted = self.done + n > self.size
        self.done = high
        if high > low:
            self.reads.append((low + 1, high))
        return low, high

    def _between(self, low: int, high: int) -> DataFrame:
        return self.rows.where((F.col("rank") > low) & (F.col("rank") <= high))

    def take(self, n: int) -> DataFrame:
        """The next n objects (key, worst, best)."""
        return self._between(*self._advance(n)).select("key", F.col("grade").alias("worst"), F.col("grade").alias("best"))

    def objects(self, n: int) -> list[tuple]:
        """The same as rows, of which more are fetched at once than a step takes."""
        low, high = self._advance(n)
        first, held = self._held
        if high > first + len(held):
            upto = max(high, low + FETCHED)
            held = [(key, grade, grade) for key, grade, _ in sorted((tuple(r) for r in self._between(low, upto).select("key", "grade", "rank").collect()), key=lambda r: r[2])]
            first, self._held = low, (low, held)
        return held[low - first : high - first]

    def exact(self, keys: DataFrame) -> DataFrame:
        """(key, total) by random access."""
        return self.rows.join(keys, "key", "left_semi").select("key", F.col("grade").alias("total"))

    def edges(self) -> list[int]:
        return []

    def lists(self) -> list[Listed]:
        return [self]


class RangeJoin:
    """Incremental join on the key of two or more inputs, whose objects carry ranges of grades.

    ``depths`` are the objects read of each input per step (1 and p in a binary join).
    ``ranges``: ``frozen`` takes an object's range as it was handed over, ``live`` asks
    the input again what it knows, ``exact`` reports only what is known exactly.
    ``ties``: ``canonical`` reports by (score desc, key), ``any`` as soon as nothing can be
    better.  ``report``: ``complete`` waits until an object was met everywhere.
    ``match="inner"`` never reports objects that some input lacks.  Frozen ranges
    of exhausted inputs that overlap are resolved by random access (``resolved``).
    """

    def __init__(self, inputs: Sequence, combine: str | Combine = "sum", depths: Sequence[int] | None = None, ranges: str = "frozen", ties: str = "canonical", report: str = "any", match: str = "outer", bottom: str = "best", step: int = 64, growth: float = 1.0, floor: float = 0):
        self.inputs, self.c, m = list(inputs), resolve(combine), len(inputs)
        self.depths = list(depths or [1] * m)
        self.ranges, self.ties, self.report, self.match, self.low, self.floor = ranges, ties, report, match, bottom, floor
        self.step, self.growth = step, growth
        self.bottoms = [math.inf] * m
        self.reads = [0] * m
        self.state: DataFrame | None = None  # (key, w0, b0, w1, b1, ...), null where not met
        self.held: dict[object, list] | None = {} if growth == 0 and ranges == "frozen" and match == "outer" else None  # the same of the objects not handed on, while there is no table
        self.gone: list = []  # keys handed on
        self._gone_of_held: set = set()
        self.reported, self.rounds, self.resolved, self.max_buffer = 0, 0, 0, 0
        self.exhausted, self.bottom = False, math.inf

    # -- knowledge ---------------------------------------------------------

    def _low(self) -> list[float]:
        return [self.floor if x.exhausted else b for x, b in zip(self.inputs, self.bottoms, strict=True)]

    def _ended(self) -> bool:
        return all(x.exhausted for x in self.inputs)

    def _known(self) -> DataFrame:
        """(key, full, worst, best) of every object met, by what is known now."""
        low = self._low()
        state = self.state
        for i, x in enumerate(self.inputs):
            if self.ranges != "frozen" and isinstance(x, RangeJoin) and x.state is not None:
                now = x._known().select("key", F.col("worst").alias("nw"), F.col("best").alias("nb"))
                here = F.col(f"w{i}").isNotNull()
                state = state.join(now, "key", "left").withColumn(f"b{i}", F.when(here, F.coalesce("nb", f"b{i}"))).withColumn(f"w{i}", F.when(here, F.coalesce("nw", f"w{i}"))).drop("nw", "nb")
        m = range(len(self.inputs))
        full = reduce(lambda a, b: a & b, [F.col(f"w{i}").isNotNull() for i in m])
        worst = self.c.column([F.coalesce(F.col(f"w{i}"), F.lit(self.floor)) for i in m])
        best = self.c.column([F.coalesce(F.col(f"b{i}"), F.lit(b)) for i, b in enumerate(low)])
        missing = [F.col(f"w{i}").isNull() for i, x in enumerate(self.inputs) if x.exhausted]
        if self.match == "inner" and missing:
            state = state.where(~reduce(lambda a, b: a | b, missing))
        return state.select("key", full.alias("full"), worst.alias("worst"), best.alias("best"))

    def _waiting(self) -> DataFrame:
        known = self._known()
        if self.gone:
            gone = known.sparkSession.createDataFrame([(k,) for k in self.gone], known.select("key").schema)
            known = known.join(gone, "key", "left_anti")
        return known

    def _report(self, n: int) -> list[tuple]:
        """Up to n objects that nothing else can beat, best first, as (pos, key, worst, best)."""
        if (self.state is None and not self.held) or any(math.isinf(b) for b in self._low()):
            return []
        rows, rival = self._best(n) if self.held is None else self._best_held(n)
        if not rows:
            return []
        done = self._ended()
        after: list = [None] * len(rows)
        for j in range(len(rows) - 1, -1, -1):
            after[j] = rival
            mine = (-rows[j]["best"], rows[j]["key"])
            rival = mine if rival is None else min(rival, mine)
        theta = -math.inf if done else self.c.value(self._low())
        out = []
        for r, other in zip(rows, after, strict=True):
            if self.ties == "canonical":
                ok = (done or r["worst"] > theta) and (other is None or (-r["worst"], r["key"]) < other)
            else:
                ok = r["worst"] >= theta and (other is None or r["worst"] >= -other[0])
            if not ok:
                break
            out.append((self.reported + len(out) + 1, r["key"], r["worst"], r["best"]))
        self.reported += len(out)
        self.gone += [o[1] for o in out]
        if self.held is not None:
            for o in out:
                del self.held[o[1]]
                self._gone_of_held.add(o[1])
        self.bottom = min([self.bottom, *(o[2] if self.low == "worst" else o[3] for o in out)])
        return out

    def _best_held(self, n: int) -> tuple[list[dict], tuple | None]:
        """What ``_best`` gives, of the rows held."""
        low, done = self._low(), self._ended()
        waiting = []
        for key, v in self.held.items():
            worst = self.c.value([self.floor if w is None else w for w in v[::2]])
            waiting.append((-worst, -self.c.value([x if b is None else b for b, x in zip(v[1::2], low, strict=True)]), key))
        ready = waiting
        if self.report == "complete" and not done:
            ready = [r for r in waiting if None not in self.held[r[2]]]
        top = heapq.nsmallest(n, ready)
        chosen = {r[2] for r in top}
        rival = min(((b, key) for _, b, key in waiting if key not in chosen), default=None)
        return [{"key": key, "worst": -w, "best": -b} for w, b, key in top], rival

    def _best(self, n: int) -> tuple[list, tuple | None]:
        """The n best of the objects that may be reported, in order, and (-best, key) of the best of all others."""
        waiting = self._waiting()
        done = self._ended()
        ready = waiting
        if self.match == "inner" or (self.report == "complete" and not done):
            ready = ready.where("full")
        if self.ranges == "exact":
            ready = ready.where("worst = best")
        order = [F.col("worst").desc(), F.col("best").desc(), F.col("key")]
        # the objects asked for are few; all others are aggregated where they lie
        top = ready.orderBy(*order).limit(n).select("key", "worst", "best")
        best_other = waiting.join(top.select("key"), "key", "left_anti").agg(F.min(F.struct((-F.col("best")).alias("minus"), F.col("key"))).alias("rest"))
        rows = sorted(top.crossJoin(F.broadcast(best_other)).collect(), key=lambda r: (-r["worst"], -r["best"], r["key"]))  # at most n
        return rows, tuple(rows[0]["rest"]) if rows and rows[0]["rest"] is not None else None

    # -- work ----------------------------------------------------------------

    def _deepen_held(self, size: int) -> None:
        for i, (x, d) in enumerate(zip(self.inputs, self.depths, strict=True)):
            if x.exhausted:
                continue
            got = x.objects(size * d)
            self.reads[i] += len(got)
            if not isinstance(x, Listed):
                self.bottoms[i] = min(self.bottoms[i], x.bottom)
            elif got:
                self.bottoms[i] = min(self.bottoms[i], got[-1][1])
            for key, worst, best in got:
                if key not in self._gone_of_held:
                    v = self.held.setdefault(key, [None] * (2 * len(self.inputs)))
                    if v[2 * i] is None:
                        v[2 * i : 2 * i + 2] = worst, best
        self.rounds += 1
        if len(self.held) + len(self._gone_of_held) > HELD:
            self._to_table()

    def _to_table(self) -> None:
        """What is held as a table; the objects handed on are left out, as they are never reported again."""
        first = self.lists()[0].rows
        kind = first.schema["grade"].dataType.simpleString()
        columns = ", ".join(f"{f}{i} {kind}" for i in range(len(self.inputs)) for f in "wb")
        rows = [(key, *v) for key, v in self.held.items()]
        self.state = written(first.sparkSession.createDataFrame(rows, f"key {first.schema['key'].dataType.simpleString()}, {columns}"), "state")
        self.held = None

    def _deepen(self, size: int) -> None:
        if self.held is not None:
            return self._deepen_held(size)
        parts, ends = [], []
        m = range(len(self.inputs))
        for i, (x, d) in enumerate(zip(self.inputs, self.depths, strict=True)):
            if x.exhausted:
                continue
            before = x.done if isinstance(x, Listed) else x.reported
            got = x.take(size * d)
            self.reads[i] += (x.done if isinstance(x, Listed) else x.reported) - before
            if isinstance(x, Listed):
                ends.append(x.rows.where(F.col("rank") == x.done).select(F.lit(i).alias("input"), "grade"))
            else:
                self.bottoms[i] = min(self.bottoms[i], x.bottom)
            own = [F.col(f).alias(f"{f[0]}{i}") for f in ("worst", "best")]
            parts.append(got.select("key", *(c for j in m for c in (own if j == i else (F.lit(None).cast(got.schema["worst"].dataType).alias(f"w{j}"), F.lit(None).cast(got.schema["worst"].dataType).alias(f"b{j}"))))))
        self.rounds += 1
        if ends:
            for i, grade in reduce(DataFrame.unionByName, ends).collect():  # a number per list
                self.bottoms[i] = min(self.bottoms[i], grade)
        if self.state is not None:
            parts.insert(0, self.state)
        columns = [f"{f}{i}" for i in m for f in "wb"]
        self.state = written(reduce(DataFrame.unionByName, parts).groupBy("key").agg(*(F.max(c).alias(c) for c in columns)), "state")

    def _resolve(self) -> None:
        """Exact grades in place of frozen ranges that will overlap for good."""
        if self.held is not None:
            self._to_table()
        keys = written(self._waiting().select("key"), "unresolved")
        self.resolved += keys.count()
        state = self.state
        for i, x in enumerate(self.inputs):
            if isinstance(x, RangeJoin):
                total = x.exact(keys)
                state = state.join(total, "key", "left")
                state = state.withColumn(f"w{i}", F.coalesce("total", f"w{i}")).withColumn(f"b{i}", F.coalesce("total", f"b{i}")).drop("total")
        self.state = written(state, "state")

    def _found(self, n: int) -> list[tuple]:
        """The next n objects (pos, key, worst, best), fewer at the end."""
        found: list[tuple] = []
        stuck = False
        while len(found) < n:
            more = self._report(min(n - len(found), MOST))
            if more:
                found += more
            elif not self._ended():
                self._deepen(max(self.step, int(self.growth * self.reads[0])) if self.growth else self.step)
            elif stuck or self.ranges != "frozen" or (not self.held if self.state is None else self._waiting().isEmpty()):
                self.exhausted = True
                break
            else:
                self._resolve()
                stuck = True
        return found

    def objects(self, n: int) -> list[tuple]:
        """The next n objects (key, worst, best) as rows."""
        return [f[1:] for f in self._found(n)]

    def take(self, n: int) -> DataFrame:
        """The next n objects (pos, key, worst, best), fewer at the end."""
        found = self._found(n)
        first = self.lists()[0].rows
        kind = first.schema["grade"].dataType.simpleString()
        return first.sparkSession.createDataFrame(found, f"pos bigint, key {first.schema['key'].dataType.simpleString()}, worst {kind}, best {kind}")

    def exact(self, keys: DataFrame) -> DataFrame:
        """(key, total) of these keys by random access to the lists below."""
        parts = [x.exact(keys).select("key", *(F.col("total").alias(f"t{j}") if j == i else F.lit(None).cast("bigint").alias(f"t{j}") for j in range(len(self.inputs)))) for i, x in enumerate(self.inputs)]
        met = reduce(DataFrame.unionByName, parts).groupBy("key").agg(*(F.max(f"t{j}").alias(f"t{j}") for j in range(len(self.inputs))))
        return met.select("key", self.c.column([F.coalesce(F.col(f"t{j}"), F.lit(self.floor)) for j in range(len(self.inputs))]).alias("total"))

    def answers(self, n: int) -> DataFrame:
        """The next n objects with exact scores: (rank_out, key, score), as a table of their own.

        As a table also because Spark 4.1 plans the union of several such batches wrongly:
        it takes the lists' lookups for partitioned alike and skips the final aggregate.
        """
        out = self.take(n)
        total = self.exact(out.select("key"))
        return written(out.join(total, "key").select(F.col("pos").alias("rank_out"), "key", F.col("total").alias("score")), "answers")

    # -- counts ----------------------------------------------------------------

    def edges(self) -> list[int]:
        """Objects carried over each edge, lowest join first."""
        return [e for x in self.inputs for e in x.edges()] + list(self.reads)

    def lists(self) -> list[Listed]:
        return [s for x in self.inputs for s in x.lists()]

    def accesses(self) -> list[int]:
        return [s.done for s in self.lists()]
