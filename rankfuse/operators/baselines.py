"""The algorithms that ranked joins are compared with, over lists in order of rank.

An algorithm is a schedule, which says how deep each list has been read after
step t, and a stop rule, which once true stays true.  The last step is therefore
found by search, one job judging many steps over the prefix read so far; a list is
read again only when the prefix grows, eightfold, and the driver sees numbers only.
The depths and random accesses are those of the row-at-a-time algorithms.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.combine import Combine, resolve
from ..sources.ranked import with_rank, written
from .bulk import best, cutoff_topk, everywhere, finish, lookup, naive, worst

__all__ = ["ca_topk", "cutoff_topk", "fa_topk", "multistep_topk", "naive", "nra_topk", "properties", "quick_combine_topk", "stream_combine_topk", "ta_topk"]


@dataclass
class Cost:
    """What an algorithm read: depth of each list, random accesses, and tries of its stop rule."""

    depths: list[int] = field(default_factory=list)
    random: int = 0
    tries: int = 0


def ranked(inputs: Sequence[DataFrame]) -> list[DataFrame]:
    """Inputs with their ranks; those that have them already are taken as they are."""
    return [x if "rank" in x.columns else written(with_rank(x), "ranked") for x in inputs]


class Prefix:
    """The lists down to some depth, one row per object with the grade and rank it has in each."""

    def __init__(self, inputs: Sequence[DataFrame], c: Combine):
        self.inputs, self.c, self.m = list(inputs), c, len(inputs)
        sizes = reduce(DataFrame.unionByName, [x.select(F.lit(i).alias("input"), "rank") for i, x in enumerate(inputs)]).groupBy("input").agg(F.max("rank").alias("n")).collect()  # a number per list
        self.sizes = [dict(map(tuple, sizes)).get(i, 0) for i in range(self.m)]
        self.depth, self.rows = 0, None

    @property
    def longest(self) -> int:
        return max(self.sizes)

    def reach(self, depth: int) -> None:
        if self.rows is None or depth > self.depth:
            self.depth = depth
            tagged = reduce(DataFrame.unionByName, [x.where(F.col("rank") <= depth).select("key", "grade", "rank", F.lit(i).alias("input")) for i, x in enumerate(self.inputs)])
            columns = [F.max(F.when(F.col("input") == i, F.col(c))).alias(f"{c[0]}{i}") for i in range(self.m) for c in ("grade", "rank")]
            self.rows = written(tagged.groupBy("key").agg(*columns), "prefix")

    def bottoms(self, depths: Sequence[int]) -> list[float]:
        """Grades last seen; 0 once a list was read past its end."""
        self.reach(max(min(d, n) for d, n in zip(depths, self.sizes, strict=True)))
        at = [F.max(F.when(F.col(f"r{i}") == min(d, n), F.col(f"g{i}"))).alias(f"x{i}") for i, (d, n) in enumerate(zip(depths, self.sizes, strict=True))]
        row = self.rows.agg(*at).first()
        return [0 if d > n else (row[i] or 0) for i, (d, n) in enumerate(zip(depths, self.sizes, strict=True))]

    def state(self, depths: Sequence[int], known: Sequence = ()) -> DataFrame:
        """(key, g0.., r0..) of what was met at these depths; objects in ``known`` with all their grades (``full`` columns)."""
        self.reach(max(min(d, n) for d, n in zip(depths, self.sizes, strict=True)))
        met = [F.when(F.col(f"r{i}") <= d, F.col(f"g{i}")).alias(f"g{i}") for i, d in enumerate(depths)]
        out = self.rows.where(reduce(lambda a, b: a | b, [F.col(f"r{i}") <= d for i, d in enumerate(depths)])).select("key", *met)
        if known:
            keys = [k for k, _ in known]
            full = out.sparkSession.createDataFrame([(k, *g) for k, g in known], out.schema)
            out = out.where(~F.col("key").isin(keys)).unionByName(full)
        return out


#: Steps that one job judges side by side.
SIDE_BY_SIDE = 16


def first_step(holds: Callable[[list[int]], dict[int, bool]], start: int, last: int) -> int:
    """Least step at which a rule holds that stays true once it is; ``last`` if none before.

    Many steps are judged at once, first in growing reach, then between the last that
    fails and the first that holds.
    """
    low, high = 0, None
    reach = min(max(start, SIDE_BY_SIDE), last)
    while high is None:
        tried = sorted({low + max(1, (reach - low) * i // SIDE_BY_SIDE) for i in range(1, SIDE_BY_SIDE + 1)} - {last})
        judged = holds(tried) if tried else {}
        high = next((t for t in tried if judged[t]), None)
        low = max([low, *(t for t in tried if not judged[t])]) if high is None else max([low, *(t for t in tried if t < high)])
        if high is None:
            if reach >= last:
                high = last
            reach = min(8 * reach, last)
    while high - low > 1:
        tried = sorted({low + max(1, (high - low) * i // (SIDE_BY_SIDE + 1)) for i in range(1, SIDE_BY_SIDE + 1)} - {low, high})
        judged = holds(tried)
        high = next((t for t in tried if judged[t]), high)
        low = max([low, *(t for t in tried if t < high)])
    return high


def _states(p: Prefix, steps: dict[int, list[int]], known: Sequence = ()) -> DataFrame:
    """(t, key, full, worst, best, theta) of all objects met, for many steps at once."""
    p.reach(max(min(d, n) for depths in steps.values() for d, n in zip(depths, p.sizes, strict=True)))
    m, spark = range(p.m), p.rows.sparkSession
    listed = spark.createDataFrame([(t, *d) for t, d in steps.items()], "t bigint, " + ", ".join(f"d{i} bigint" for i in m))
    each = p.rows.crossJoin(F.broadcast(listed))  # the driver made the list of steps
    each = each.where(reduce(lambda a, b: a | b, [F.col(f"r{i}") <= F.col(f"d{i}") for i in m]))
    over = W.partitionBy("t")
    low = [F.when(F.col(f"d{i}") > n, 0).otherwise(F.max(F.when(F.col(f"r{i}") == F.col(f"d{i}"), F.col(f"g{i}"))).over(over)).alias(f"x{i}") for i, n in enumerate(p.sizes)]
    sure = F.col("key").isin([k for k, _ in known]) if known else F.lit(False)
    each = each.select("t", "key", *low, *(F.when((F.col(f"r{i}") <= F.col(f"d{i}")) | sure, F.col(f"g{i}")).alias(f"g{i}") for i in m))
    if known:  # objects looked up have all their grades, of whatever depth
        full = spark.createDataFrame([(k, *g) for k, g in known], p.rows.select("key", *(f"g{i}" for i in m)).schema).toDF("key", *(f"f{i}" for i in m))
        each = each.join(F.broadcast(full), "key", "left").select("t", "key", *(f"x{i}" for i in m), *(F.coalesce(f"f{i}", f"g{i}").alias(f"g{i}") for i in m))
    x = [F.coalesce(F.col(f"x{i}"), F.lit(0)) for i in m]
    top = p.c.column([F.coalesce(F.col(f"g{i}"), b) for i, b in enumerate(x)])
    return each.select("t", "key", everywhere(p.m).alias("full"), worst(p.c, p.m).alias("worst"), top.alias("best"), p.c.column(x).alias("theta"))


def _separated(p: Prefix, steps: dict[int, list[int]], k: int, complete: bool = False, known: Sequence = ()) -> dict[int, bool]:
    """For each step whether no object outside the k best, met or not, can be better than the k-th worst total; ranges may be open."""
    state = _states(p, steps, known)
    lead = [F.col("full").desc()] if complete else []
    pos = F.row_number().over(W.partitionBy("t").orderBy(*lead, *_order()))
    chosen = (F.col("pos") <= k) & (F.col("full") if complete else F.lit(True))
    rows = state.withColumn("pos", pos).groupBy("t").agg(F.min(F.when(chosen, F.col("worst"))).alias("low"), F.count_if(chosen).alias("n"), F.max(F.when(~chosen, F.col("best"))).alias("rest"), F.max("theta").alias("theta")).collect()  # a row per step
    out = dict.fromkeys(steps, False)
    out.update({r["t"]: r["n"] == k and r["low"] >= max(r["theta"], r["rest"] if r["rest"] is not None else 0) for r in rows})
    return out


def _bounded(p: Prefix, depths: Sequence[int], known: Sequence = ()) -> DataFrame:
    return _states(p, {0: list(depths)}, known)


def _order():
    return [F.col("worst").desc(), F.col("best").desc(), F.col("key")]


def nra_topk(inputs: Sequence[DataFrame], k: int, combine: str | Combine = "sum", cost: Cost | None = None, complete: bool = False) -> DataFrame:
    """No random access: (rank_out, key, worst, best, depth), stopped at the first depth that separates k objects, their ranges open or not.

    With ``complete`` only objects met in every list are reported (and have points for ranges).
    """
    c, cost = resolve(combine), cost or Cost()
    p = Prefix(ranked(inputs), c)

    def holds(steps: list[int]) -> dict[int, bool]:
        cost.tries += 1
        return _separated(p, {d: [d] * p.m for d in steps}, k, complete)

    d = first_step(holds, 4 * k, p.longest + 1)
    cost.depths = [min(d, n) for n in p.sizes]
    state = _bounded(p, [d] * p.m)
    if complete and d <= p.longest:
        state = state.where("full")
    top = state.orderBy(*_order()).limit(k)
    return top.select(F.row_number().over(W.orderBy(*_order())).cast("bigint").alias("rank_out"), "key", "worst", "best", F.lit(d).cast("bigint").alias("depth"))


def stream_combine_topk(inputs: Sequence[DataFrame], k: int, combine: str | Combine = "sum", cost: Cost | None = None) -> DataFrame:
    """Report only objects met in every list: (rank_out, key, score, depth)."""
    return nra_topk(inputs, k, combine, cost, complete=True).select("rank_out", "key", F.col("worst").alias("score"), "depth")


def fa_topk(inputs: Sequence[DataFrame], k: int, combine: str | Combine = "sum", cost: Cost | None = None) -> DataFrame:
    """Read to the depth at which k objects were met everywhere, look up all objects met, keep the best: (rank_out, key, score)."""
    c, m, cost = resolve(combine), len(inputs), cost or Cost()
    inputs = ranked(inputs)
    ranks = reduce(DataFrame.unionByName, [x.select("key", "rank") for x in inputs])
    full = ranks.groupBy("key").agg(F.count(F.lit(1)).alias("lists"), F.max("rank").alias("deepest")).where(F.col("lists") == m)
    depth = full.select("deepest").orderBy("deepest").limit(k).agg(F.max("deepest").alias("d"), F.count(F.lit(1)).alias("n")).first()
    if depth["n"] < k:
        return naive(inputs, k, c)
    cost.depths = [depth["d"]] * m
    met = written(ranks.where(F.col("rank") <= depth["d"]).groupBy("key").agg(F.count(F.lit(1)).alias("lists")), "met")
    n, seen = met.agg(F.count(F.lit(1)), F.sum("lists")).first()
    cost.random = n * m - seen
    scored = written(lookup(inputs, met, n).select("key", worst(c, m).alias("score")), "scored")
    # objects that tie with the k-th but lie deeper may lead by key; then everything is scored
    kth = finish(scored, k).agg(F.min("score")).first()[0]
    bottoms = reduce(DataFrame.unionByName, [x.where(F.col("rank") == depth["d"]).select(F.lit(i).alias("i"), "grade") for i, x in enumerate(inputs)]).collect()  # a number per list
    return finish(scored, k) if kth > c.value([g for _, g in sorted(map(tuple, bottoms))]) else naive(inputs, k, c)


def ta_topk(inputs: Sequence[DataFrame], k: int, combine: str | Combine = "sum", policy: str = "round_robin", cost: Cost | None = None, block: int = 1) -> DataFrame:
    """Look every object up as it is met; stop when k scores reach the total of the grades last seen: (rank_out, key, score).

    ``policy``: ``round_robin`` reads all lists in turn and tests after each turn, ``fixed``
    tests after each read, ``steepest`` reads next the list whose grades fell most over
    its last ``block`` objects (judged from these grades alone).
    """
    c, cost = resolve(combine), cost or Cost()
    p = Prefix(ranked(inputs), c)
    schedule = _schedule(p, policy, block)
    scored: list = [0, None]

    def met(steps: dict[int, list[int]]) -> DataFrame:
        """(t, key, score, theta) of all objects met at these steps."""
        state = _states(p, steps).select("t", "key", "theta")
        if scored[0] < p.depth:  # totals of all objects within reach
            full = lookup(p.inputs, p.rows.select("key"), sum(p.sizes)).select("key", worst(c, p.m).alias("score"))
            scored[:] = [p.depth, written(full, "scored")]
        return state.join(scored[1], "key")

    def holds(tried: list[int]) -> dict[int, bool]:
        cost.tries += 1
        steps = {t: d for t in tried if min(d := schedule(t)) > 0}
        out = dict.fromkeys(tried, False)
        if steps:
            pos = F.row_number().over(W.partitionBy("t").orderBy(F.col("score").desc()))
            rows = met(steps).withColumn("pos", pos).where(F.col("pos") <= k).groupBy("t").agg(F.min("score").alias("low"), F.count(F.lit(1)).alias("n"), F.max("theta").alias("theta")).collect()  # a row per step
            out.update({r["t"]: r["n"] == k and r["low"] >= r["theta"] for r in rows})
        return out

    t = first_step(holds, 4 * k, schedule(None))
    depths = schedule(t)
    cost.depths = [min(d, n) for d, n in zip(depths, p.sizes, strict=True)]
    seen = met({t: depths}).select("key", "score")
    cost.random = seen.count() * (p.m - 1)
    out = written(finish(seen, k), "top")
    kth = out.agg(F.min("score")).first()[0]
    # an unmet object may tie with the k-th and lead by key
    return out if kth is not None and kth > c.value(p.bottoms(depths)) else naive(p.inputs, k, c)


def _schedule(p: Prefix, policy: str, block: int) -> Callable[[int | None], list[int] | int]:
    """Depths of the lists after step t; for None the number of steps."""
    m = p.m
    if policy == "round_robin":
        return lambda t: p.longest + 1 if t is None else [t] * m
    if policy == "fixed":
        return lambda t: m * (p.longest + 1) if t is None else [t // m + (i < t % m) for i in range(m)]
    taken: list[list[int]] = [[0] * m]
    falls: dict[tuple[int, int], float] = {}
    reach = [0]

    def grades(depth: int) -> None:
        """Grades at the ends of blocks, a few numbers per list."""
        reach[0] = depth
        rows = reduce(DataFrame.unionByName, [x.where((F.col("rank") <= depth) & ((F.col("rank") % block == 0) | (F.col("rank") == 1))).select(F.lit(i).alias("i"), "rank", "grade") for i, x in enumerate(p.inputs)])
        falls.update({(r["i"], r["rank"]): r["grade"] for r in rows.collect()})

    def after(t: int | None) -> list[int] | int:
        if t is None:
            return sum(-(-n // block) for n in p.sizes)
        while len(taken) <= t:
            now = taken[-1]
            if max(now) + block > reach[0]:
                grades(max(64 * block, 2 * reach[0]))

            def fall(i: int) -> float:
                if now[i] >= p.sizes[i]:
                    return -1
                if now[i] < max(2, block + 1):
                    return float("inf")
                return falls[i, max(1, now[i] - block)] - falls[i, now[i]]

            lead = max(range(m), key=lambda i: (fall(i), -i))
            taken.append([min(d + block, p.sizes[i]) if i == lead else d for i, d in enumerate(now)])
        return taken[t]

    return after


def multistep_topk(inputs: Sequence[DataFrame], k: int, combine: str | Combine = "sum", cost: Cost | None = None) -> DataFrame:
    """Threshold algorithm that tests after each read, in the order of the lists."""
    return ta_topk(inputs, k, combine, "fixed", cost)


def quick_combine_topk(inputs: Sequence[DataFrame], k: int, combine: str | Combine = "sum", cost: Cost | None = None, block: int = 1) -> DataFrame:
    """Threshold algorithm that reads where grades fall fastest."""
    return ta_topk(inputs, k, combine, "steepest", cost, block)


def ca_topk(inputs: Sequence[DataFrame], k: int, combine: str | Combine = "sum", h: int = 20, cost: Cost | None = None) -> DataFrame:
    """Bounds as without random access, but after every ``h`` steps the incomplete object of the highest bound is looked up: (rank_out, key, score).

    ``h`` is what a random access costs, in sorted ones.
    """
    c, cost = resolve(combine), cost or Cost()
    p = Prefix(ranked(inputs), c)
    known: list[tuple] = []
    done = 0
    while True:
        last = min(done + h, p.longest + 1)
        p.reach(min(max(last, 2 * k), p.longest))
        # steps of this phase before its look-up, then the step with it
        inner = {s: [s] * p.m for s in range(done + 1, last)}
        judged = _separated(p, inner, k, known=known) if inner else {}
        d = next((s for s in inner if judged[s]), last)
        if d == last and last <= p.longest:
            state = p.state([last] * p.m, known)
            part = state.where(~everywhere(p.m)).select("key", best(c, p.bottoms([last] * p.m)).alias("b"), *(f"g{i}" for i in range(p.m)))
            lead = part.orderBy(F.col("b").desc(), "key").limit(1).collect()
            if lead:
                cost.random += sum(lead[0][f"g{i}"] is None for i in range(p.m))
                own = p.rows.sparkSession.createDataFrame([(lead[0]["key"],)], p.rows.select("key").schema)
                full = lookup(p.inputs, own, 1).first()
                known.append((lead[0]["key"], [full[f"g{i}"] or 0 for i in range(p.m)]))
            if not _separated(p, {last: [last] * p.m}, k, known=known)[last]:
                done = last
                continue
        break
    cost.depths = [min(d, n) for n in p.sizes]
    bottoms = p.bottoms([d] * p.m)
    state = _bounded(p, [d] * p.m, known)
    top = state.orderBy(*_order()).limit(k)
    low = top.agg(F.min("worst")).first()[0]
    # whoever may tie with the k-th is looked up, so that the order by score and key is exact
    near = written(state.where(F.col("best") >= F.lit(low)).select("key"), "near")
    if low <= c.value(bottoms):
        return naive(p.inputs, k, c)
    return finish(lookup(p.inputs, near, near.count()).select("key", worst(c, p.m).alias("score")), k)


def properties(spark) -> DataFrame:
    """(algorithm, needs_random_access, pipelined, join_condition)."""
    rows = [
        ("FA", True, False, "key"), ("TA", True, False, "key"), ("multi-step", True, False, "key"), ("quick-combine", True, False, "key"),
        ("stream-combine", False, True, "key"), ("NRA", False, False, "key"), ("best-first", False, True, "general"),
        ("range-graded", False, True, "key"), ("multi-way", False, False, "key"),
    ]
    return spark.createDataFrame(rows, "algorithm string, needs_random_access boolean, pipelined boolean, join_condition string")
