"""Ranked joins as a user calls them."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.combine import Combine, resolve
from .operators import bulk
from .operators.baselines import ranked
from .operators.bestfirst import best_first_join
from .operators.incremental import Listed, RangeJoin
from .plans import rules
from .plans.nodes import Join, Keep, Node, Scan, Select, StopAfter, leaves

__all__ = ["RankedFrame", "best_first_join", "multiway_rank_join", "range_rank_join", "range_rank_join_n", "rank_pipeline", "scan"]

_views: dict[tuple[int, str], Node] = {}  # by session and name


@dataclass
class RankedFrame:
    """An incremental ranked result: nothing runs until answers are asked for."""

    node: Node
    strategy: str = "auto"  # auto, rounds or naive
    handed_out: int = 0
    report: bulk.Report = field(default_factory=bulk.Report)
    stats: bulk.Stats | None = None  # found once, used by every later batch
    how: dict = field(default_factory=dict)  # ranges, ties, report, literal, ... of the incremental way
    stream: RangeJoin | Listed | None = None  # open since the first batch

    def stop_after(self, k: int) -> DataFrame:
        """The k best as (rank_out, key, score): exact, best first, ties by key."""
        node = rules.push_select(self.node)
        flat = rules.flatten(node)
        self.report = bulk.Report()
        if flat is None:
            return self._nested(node, k)
        scans, combine, depths, match = flat
        inputs = [s.df for s in scans]
        if combine is None:
            return bulk.finish(inputs[0].select("key", F.col("grade").alias("score")), k)
        how = self.strategy
        if how == "auto":
            self.stats = self.stats or bulk.statistics(inputs)
            how, _ = rules.choose(inputs, k, combine, stats=self.stats)
        if how == "naive":
            self.report.plan = "one pass"
            return bulk.naive(inputs, k, combine, match)
        return bulk.multiway(inputs, k, combine, match, depths, report=self.report, stats=self.stats)

    def _nested(self, node: Node, k: int) -> DataFrame:
        """Trees whose functions differ by level: scores from the bottom up."""
        return bulk.finish(self._scores(node), k)

    def _scores(self, node: Node) -> DataFrame:
        if isinstance(node, Scan):
            return node.df.select("key", F.col("grade").alias("score"))
        if isinstance(node, StopAfter):
            return RankedFrame(node.child).stop_after(node.k).select("key", "score")
        if isinstance(node, Select):
            return self._scores(node.child).where(node.condition)
        if isinstance(node, Keep):
            return self._scores(node.child).join(node.keys.select(node.keys.columns[0]).toDF("key"), "key", "left_semi")
        parts = [self._scores(c).select("key", F.col("score").alias("grade")) for c in node.parts]
        state = bulk.grades_by_key(parts)
        if node.match == "inner":
            state = state.where(bulk.everywhere(len(parts)))
        return state.select("key", bulk.worst(node.combine, len(parts)).alias("score"))

    def open(self) -> RangeJoin:
        """The incremental operator of this plan: the plan as it is written with ``literal=True``, else one join of all lists where it can be flattened."""
        how = dict(self.how)
        literal = how.pop("literal", False)
        node = rules.push_select(self.node)
        flat = None if literal else rules.flatten(node)
        if flat is not None:
            scans, combine, depths, match = flat
            each = [Listed(x) for x in ranked([s.df for s in scans])]
            return RangeJoin(each, combine or resolve("sum"), [int(d) for d in depths], match=match, **how)

        def build(n: Node) -> RangeJoin | Listed:
            if isinstance(n, Join):
                return RangeJoin([build(c) for c in n.parts], n.combine, [1] + [n.p] * (len(n.parts) - 1), match=n.match, **how)
            df = n.df if isinstance(n, Scan) else self._scores(n).select("key", F.col("score").alias("grade"))
            return Listed(ranked([df])[0])

        top = build(node)
        return top if isinstance(top, RangeJoin) else RangeJoin([top], "sum", **how)

    def next_batch(self, j: int) -> DataFrame:
        """The next j answers (rank_out, key, score); how many there will be need not be known.

        The operator stays open between calls and reads on where it stopped.
        """
        self.stream = self.stream or self.open()
        self.handed_out += j
        return self.stream.answers(j)

    def close(self) -> None:
        self.stream, self.handed_out = None, 0

    def ranged(self, k: int) -> DataFrame:
        """The k best with the ranges an operator without random access would know: (rank_out, key, worst, best)."""
        scans, combine, _, _ = rules.flatten(rules.push_select(self.node))
        return bulk.ranged([s.df for s in scans], k, combine)

    def filter(self, condition: Column | str) -> RankedFrame:
        """A selection on the key at this level of the plan; it is pushed down to the lists."""
        return RankedFrame(Select(self.node, F.expr(condition) if isinstance(condition, str) else condition), self.strategy, how=self.how)

    def keep(self, keys: DataFrame) -> RankedFrame:
        """A selection by a table of keys (its first column)."""
        return RankedFrame(Keep(self.node, keys), self.strategy, how=self.how)

    def as_view(self, name: str, k: int | None = None) -> RankedFrame:
        """Register the plan under a name for ``from_view``; with ``k`` also as a SQL view of its k best."""
        spark = leaves(self.node)[0].df.sparkSession
        _views[id(spark), name] = self.node
        if k is not None:
            self.stop_after(k).createOrReplaceTempView(name)
        return self

    @staticmethod
    def from_view(name: str, spark: SparkSession | None = None) -> RankedFrame:
        return RankedFrame(_views[id(spark or SparkSession.active()), name])

    def explain(self, k: int = 10) -> str:
        node = rules.push_select(StopAfter(self.node, k))
        flat = rules.flatten(node.child)
        text = "== Rank plan ==\n" + rules.describe(node)
        if flat:
            scans, combine, depths, match = flat
            if combine is not None:
                how, share = rules.choose([s.df for s in scans], k, combine)
                text += f"== Chosen ==\n{how}: {len(scans)} lists, {combine.name}, match={match}, relative depths {depths}, estimated share to read {share:.3f}\n"
        return text


def scan(df: DataFrame, name: str = "input") -> RankedFrame:
    return RankedFrame(Scan(df, name))


def _node(x: DataFrame | RankedFrame) -> Node:
    return x.node if isinstance(x, RankedFrame) else Scan(x)


def range_rank_join(left, right, combine: str | Combine = "sum", p: int = 1, match: str = "outer", strategy: str = "auto", **how) -> RankedFrame:
    """Binary rank join on the key; either side may itself be a rank join.

    ``how`` goes to the incremental way (``next_batch``): ``ranges`` (frozen, live, exact),
    ``ties`` (canonical, any), ``report`` (any, complete), ``literal``, ``step``, ``growth``.
    """
    return RankedFrame(Join((_node(left), _node(right)), resolve(combine), p, match), strategy, how=how)


def range_rank_join_n(inputs: Sequence, combine: str | Combine = "sum", match: str = "outer", strategy: str = "auto", **how) -> RankedFrame:
    return RankedFrame(Join(tuple(_node(x) for x in inputs), resolve(combine), 1, match), strategy, how=how)


def rank_pipeline(inputs: Sequence, combine: str | Combine = "sum", p: int | str | list[int] = 1, match: str = "outer", order: str = "given", strategy: str = "auto", k: int = 20, **how) -> RankedFrame:
    """Left-deep pipeline of binary joins; ``p`` is one factor, a list per stage, ``by_stage`` or ``auto``."""
    c = resolve(combine)
    nodes = [_node(x) for x in inputs]
    if order != "given":
        nodes = [nodes[i] for i in rules.order_inputs([s.df for n in nodes for s in leaves(n)], order)]
    each = rules.factors(len(nodes) - 1, p, k)
    top = nodes[0]
    for i, right in enumerate(nodes[1:]):
        top = Join((top, right), c.pair(i), each[i], match)
    return RankedFrame(top, strategy, how=how)


def multiway_rank_join(inputs: Sequence[DataFrame], k: int, combine: str | Combine = "sum", match: str = "outer") -> DataFrame:
    return bulk.multiway(list(inputs), k, combine, match)
