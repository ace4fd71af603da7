"""Set-at-a-time ranked joins: a few geometric rounds over grade prefixes.

A round fixes one grade cut-off per input.  Objects above a cut-off are met there; of
all others the cut-off bounds the grade.  One aggregate by key then gives every
met object its worst and best total, and the round decides alone:

* the k-th largest worst total M is a lower bound for the answer,
* nothing unmet can exceed the total of the cut-offs,
* if that is below M, only objects with a best total of at least M can be in the answer.

These candidates are few; their missing grades are looked up and the exact top k
follows.  Each round reads its prefixes anew: with growth 4 all earlier rounds together read
a third of the last one, and no state has to survive between rounds.
The driver sees one row per round and the cut-offs, never objects.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.combine import Combine, resolve
from ..sources.ranked import cuts as grade_cuts
from ..sources.ranked import written

GROWTH = 4
FIRST_FACTOR = 4
#: Candidates per answer above which going deeper is cheaper than looking grades up.
CANDIDATES_PER_K = 200
#: A candidate table up to this many rows is broadcast to the inputs.
BROADCAST_ROWS = 1_000_000


#: Shares of an input whose cut-offs one statistics job gives: powers of two for the rounds, even steps for estimates.
GRID = [2.0**-j for j in range(21)]
EVEN = [i / 16 for i in range(1, 16)]


@dataclass
class Stats:
    """Cut-off grades of each input by share, and row counts; one job for all inputs."""

    edges: list[dict[float, float]]
    counts: list[int]

    @property
    def largest(self) -> int:
        return max([*self.counts, 1])


def statistics(inputs: Sequence[DataFrame]) -> Stats:
    shares = sorted({*GRID, *EVEN})
    edges, counts = grade_cuts(list(inputs), shares)
    return Stats([dict(zip(shares, e, strict=True)) for e in edges], counts)


def snapped(share: float) -> float:
    """The next share of the grid that is at least this."""
    return min([g for g in GRID if g >= share], default=1.0)


@dataclass
class Report:
    """What a bulk join did; filled while it runs."""

    rounds: int = 0
    shares: list[list[float]] = field(default_factory=list)
    cuts: list[list[float]] = field(default_factory=list)
    accesses: list[int] = field(default_factory=list)
    candidates: int = 0
    plan: str = ""


def tagged(inputs: Sequence[DataFrame]) -> DataFrame:
    """All inputs as one (key, grade, input)."""
    return reduce(DataFrame.unionByName, [x.select("key", "grade", F.lit(i).alias("input")) for i, x in enumerate(inputs)])


def grades_by_key(inputs: Sequence[DataFrame]) -> DataFrame:
    """One row per object with its grades g0, g1, ..., null where it was not met: one shuffle, partial aggregation first."""
    m = len(inputs)
    return tagged(inputs).groupBy("key").agg(*(F.max(F.when(F.col("input") == i, F.col("grade"))).alias(f"g{i}") for i in range(m)))


def worst(combine: Combine, m: int, floor: int = 0) -> Column:
    return combine.column([F.coalesce(F.col(f"g{i}"), F.lit(floor)) for i in range(m)])


def best(combine: Combine, bottoms: Sequence[float]) -> Column:
    return combine.column([F.coalesce(F.col(f"g{i}"), F.lit(b)) for i, b in enumerate(bottoms)])


def everywhere(m: int) -> Column:
    return reduce(lambda a, b: a & b, [F.col(f"g{i}").isNotNull() for i in range(m)])


def bounds(inputs: Sequence[DataFrame], cutoffs: Sequence[float | None], combine: str | Combine = "sum") -> DataFrame:
    """(key, g0.., seen, worst, best) of all objects met above the cut-offs; None reads a whole input."""
    c, m = resolve(combine), len(inputs)
    prefix = [x if cut is None else x.where(F.col("grade") >= F.lit(cut)) for x, cut in zip(inputs, cutoffs, strict=True)]
    state = grades_by_key(prefix)
    seen = reduce(lambda a, b: a + b, [F.when(F.col(f"g{i}").isNotNull(), 1 << i).otherwise(0) for i in range(m)])
    return state.select("key", *(f"g{i}" for i in range(m)), seen.alias("seen"), worst(c, m).alias("worst"), best(c, [0 if cut is None else cut for cut in cutoffs]).alias("best"))


def reportable(state: DataFrame, threshold: float, k: int) -> DataFrame:
    """Objects that an incremental operator may have reported: the longest prefix by (worst desc, best desc, key) in which no later or unmet object can be better.

    Only the best k + 1 by worst and by best of each seen-mask can decide this, so
    the window runs over these few rows (the group limit prunes before the shuffle).
    """
    from pyspark.sql import Window as W

    by_w = F.row_number().over(W.partitionBy("seen").orderBy(F.col("worst").desc(), F.col("best").desc(), "key"))
    by_b = F.row_number().over(W.partitionBy("seen").orderBy(F.col("best").desc(), "key"))
    few = state.withColumn("rw", by_w).where(F.col("rw") <= k + 1).drop("rw").unionByName(state.withColumn("rb", by_b).where(F.col("rb") <= k + 1).drop("rb")).distinct()
    order = W.orderBy(F.col("worst").desc(), F.col("best").desc(), "key")
    later = F.max("best").over(order.rowsBetween(1, W.unboundedFollowing))
    ok = F.col("worst") >= F.greatest(F.coalesce(later, F.lit(threshold)), F.lit(threshold))
    return few.withColumn("ok", ok).withColumn("good", F.min(F.col("ok").cast("int")).over(order.rowsBetween(W.unboundedPreceding, 0))).withColumn("pos", F.row_number().over(order)).where((F.col("good") == 1) & (F.col("pos") <= k)).select("pos", "key", "worst", "best")


def finish(scored: DataFrame, k: int) -> DataFrame:
    """(rank_out, key, score) of the k best, ties by key."""
    from pyspark.sql import Window as W

    top = scored.select("key", F.col("score")).orderBy(F.col("score").desc(), "key").limit(k)
    return top.select(F.row_number().over(W.orderBy(F.col("score").desc(), "key")).cast("bigint").alias("rank_out"), "key", "score")


def naive(inputs: Sequence[DataFrame], k: int, combine: str | Combine = "sum", match: str = "outer") -> DataFrame:
    """Score every object, then keep the k best: one aggregate over all inputs."""
    c, m = resolve(combine), len(inputs)
    state = grades_by_key(inputs)
    if match == "inner":
        state = state.where(everywhere(m))
    return finish(state.select("key", worst(c, m).alias("score")), k)


def lookup(inputs: Sequence[DataFrame], keys: DataFrame, n: int) -> DataFrame:
    """All grades of some keys (random access): a broadcast of the keys while they are few, else a shuffle join."""
    keys = keys.select("key").distinct()
    side = F.broadcast(keys) if n <= BROADCAST_ROWS else keys.hint("merge")
    return grades_by_key([x.join(side, "key", "left_semi") for x in inputs])


def multiway(inputs: Sequence[DataFrame], k: int, combine: str | Combine = "sum", match: str = "outer", weights: Sequence[float] | None = None, first_share: float | None = None, report: Report | None = None, stats: Stats | None = None) -> DataFrame:
    """Exact top k of m ranked inputs: (rank_out, key, score).

    ``weights`` are relative depths of the inputs (a balancing factor p reads p
    times as deep on one side); they change the cost, never the answer.
    ``match="inner"`` asks for objects present in all inputs.
    """
    c, m = resolve(combine), len(inputs)
    report = report if report is not None else Report()
    report.plan = "prefix rounds"
    depth = list(weights or [1.0] * m)
    stats = stats or statistics(inputs)
    largest = stats.largest
    share = first_share or min(1.0, FIRST_FACTOR * max(k, 1) / largest)
    ladder: list[list[float]] = []
    while share < 1.0:
        ladder.append([snapped(min(1.0, share * d / min(depth))) for d in depth])
        share *= GROWTH
    for step in [*ladder, [1.0] * m]:
        report.rounds += 1
        report.shares.append(step)
        cutoffs = [None if s >= 1.0 else stats.edges[i][s] for i, s in enumerate(step)]
        report.cuts.append(cutoffs)
        if all(x is None for x in cutoffs):
            return naive(inputs, k, c, match)
        state = written(bounds(inputs, cutoffs, c).select("key", *(f"g{i}" for i in range(m)), "worst", "best"), "round")  # read twice: for the bound and for the candidates
        sure = state.where(everywhere(m)) if match == "inner" else state
        low = sure.select("worst").orderBy(F.col("worst").desc()).limit(k).agg(F.min("worst").alias("m"), F.count(F.lit(1)).alias("n")).first()
        threshold = c.value([0 if x is None else x for x in cutoffs])
        if low["n"] < k or low["m"] < threshold or (low["m"] == threshold and not c.strict):
            continue
        near = written(state.where(F.col("best") >= F.lit(low["m"])).select("key"), "candidates")
        report.candidates = near.count()
        if report.candidates > CANDIDATES_PER_K * k and report.candidates * 4 > largest:
            continue
        state = lookup(inputs, near, report.candidates)
        if match == "inner":
            state = state.where(everywhere(m))
        return finish(state.select("key", worst(c, m).alias("score")), k)
    raise AssertionError("the last round reads everything")


def ranged(inputs: Sequence[DataFrame], k: int, combine: str | Combine = "sum") -> DataFrame:
    """Top k as an operator without random access reports it: (rank_out, key, worst, best), ranges enclosing the score."""
    c, m = resolve(combine), len(inputs)
    stats = statistics(inputs)
    share = min(1.0, FIRST_FACTOR * k / stats.largest)
    while True:
        step = snapped(share)
        cutoffs: list = [None] * m if step >= 1.0 else [e[step] for e in stats.edges]
        state = written(bounds(inputs, cutoffs, c), "round")
        out = reportable(state, c.value([0 if x is None else x for x in cutoffs]), k)
        if step >= 1.0 or out.count() >= k:
            return out.select(F.col("pos").cast("bigint").alias("rank_out"), "key", "worst", "best")
        share *= GROWTH


def cutoff_topk(inputs: Sequence[DataFrame], k: int, combine: str | Combine = "sum", share: float = 0.1) -> DataFrame:
    """Top k as a filter on grades: keep objects above a cut-off in some input, and lower it until k of them beat all others."""
    c, m = resolve(combine), len(inputs)
    stats = statistics(inputs)
    while share < 1.0:
        tau = [e[snapped(share)] for e in stats.edges]
        keys = reduce(DataFrame.union, [x.where(F.col("grade") >= F.lit(t)).select("key") for x, t in zip(inputs, tau, strict=True)]).distinct()
        keys = written(keys, "kept")
        scored = lookup(inputs, keys, keys.count()).select("key", worst(c, m).alias("score"))
        if scored.where(F.col("score") > F.lit(c.value(tau))).limit(k).count() >= k:
            return finish(scored, k)
        share *= GROWTH
    return naive(inputs, k, c)


def estimate_depth(inputs: Sequence[DataFrame], k: int, combine: str | Combine = "sum", stats: Stats | None = None) -> float:
    """Share of the lists that a multi-way join reads, from grade quantiles alone (inputs taken as independent).

    The score at rank k of the sum is estimated from the quantile functions by a
    normal tail; the stop depth is where the cut-offs add up to less.
    """
    from statistics import NormalDist

    c = resolve(combine)
    stats = stats or statistics(inputs)
    even = [[e[s] for s in EVEN] for e in stats.edges]
    mids = [sum(e) / len(e) for e in even]
    spread = sum(sum((v - mu) ** 2 for v in e) / len(e) for e, mu in zip(even, mids, strict=True)) ** 0.5
    z = NormalDist().inv_cdf(max(1e-9, min(1 - 1e-9, 1 - k / stats.largest)))
    goal = c.value(mids) + z * spread
    for s in sorted({*GRID, *EVEN}):
        if c.value([e[s] for e in stats.edges]) <= goal:
            return s
    return 1.0
