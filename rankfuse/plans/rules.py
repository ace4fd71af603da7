"""Rewrites of rank plans and the choice of algorithm, order and balancing factors."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce
from itertools import combinations, permutations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.combine import Combine, Weighted, weighted
from ..operators.bulk import Stats, estimate_depth
from .nodes import Join, Keep, Node, Scan, Select, StopAfter, leaves

#: Share of the lists beyond which scoring everything in one pass is cheaper than rounds.
NAIVE_SHARE = 0.3


def push_select(node: Node) -> Node:
    """Key predicates and key tables reach every list; they never pass a stop operator."""
    if isinstance(node, (Select, Keep)):
        child = push_select(node.child)
        if isinstance(child, Join):
            return replace(child, parts=tuple(push_select(replace(node, child=c)) for c in child.parts))
        if isinstance(child, (Select, Keep)) and not isinstance(child.child, Scan):
            return replace(child, child=push_select(replace(node, child=child.child)))
        if isinstance(child, Scan):
            df = child.df.where(node.condition) if isinstance(node, Select) else child.df.join(node.keys.select(node.keys.columns[0]).toDF("key"), "key", "left_semi")
            return Scan(df, f"{child.name} selected")
        return replace(node, child=child)
    if isinstance(node, Join):
        return replace(node, parts=tuple(push_select(c) for c in node.parts))
    if isinstance(node, StopAfter):
        return replace(node, child=push_select(node.child))
    return node


def flatten(node: Node) -> tuple[list[Scan], Combine, list[float], str] | None:
    """A tree of joins as one multi-way join: scans, function, relative depths, match; None if its functions differ."""
    if isinstance(node, Scan):
        return [node], None, [1.0], "outer"
    if not isinstance(node, Join):
        return None
    inner = [flatten(c) for c in node.parts]
    if any(x is None for x in inner):
        return None
    nested = any(isinstance(c, Join) for c in node.parts)
    if nested and not node.combine.decomposable:
        return None
    scans = [s for x in inner for s in x[0]]
    if any(x[1] is not None and x[1].name != node.combine.name and {x[1].name, node.combine.name} != {"sum", "weighted"} for x in inner):
        return None
    matches = {x[3] for x, c in zip(inner, node.parts, strict=True) if isinstance(c, Join)} | {node.match}
    if len(matches) > 1:
        return None
    depths = [d * (1 if i == 0 else node.p) for i, x in enumerate(inner) for d in x[2]]
    if isinstance(node.combine, Weighted) or any(isinstance(x[1], Weighted) for x in inner):
        own = node.combine.weights if isinstance(node.combine, Weighted) else (1,) * len(inner)
        flat = [w * v for w, x in zip(own, inner, strict=True) for v in (x[1].weights if isinstance(x[1], Weighted) else (1,) * len(x[0]))]
        return scans, weighted(flat), depths, node.match
    return scans, node.combine, depths, node.match


#: Keys that the order of inputs is judged on.
SAMPLE_KEYS = 20_000


def correlations(inputs: list[DataFrame], keys: int = SAMPLE_KEYS) -> dict[tuple[int, int], float]:
    """Correlation of grades for every pair of lists, over a sample of keys chosen by their hash: one pass and one aggregate."""
    m = len(inputs)
    tagged = reduce(DataFrame.unionByName, [x.select("key", "grade", F.lit(i).alias("input")) for i, x in enumerate(inputs)])
    n = inputs[0].count()
    if n > keys:
        tagged = tagged.where(F.pmod(F.xxhash64("key"), F.lit(1 << 20)) < F.lit(max(1, (keys << 20) // n)))
    wide = tagged.groupBy("key").agg(*(F.max(F.when(F.col("input") == i, F.col("grade"))).alias(f"g{i}") for i in range(m)))
    pairs = list(combinations(range(m), 2))
    row = wide.agg(*(F.corr(f"g{i}", f"g{j}").alias(f"c{i}_{j}") for i, j in pairs)).first()
    return {(i, j): (row[f"c{i}_{j}"] or 0.0) for i, j in pairs}


def order_inputs(inputs: list[DataFrame], policy: str = "best_estimate") -> list[int]:
    """Order of a left-deep pipeline.

    ``given`` keeps it; ``best_estimate`` takes the most correlated pair first, then by
    correlation with that; ``exhaustive`` weighs every order by the sum of each further list's best
    correlation with those before it, later ones counting less.
    """
    m = len(inputs)
    if policy == "given" or m < 3:
        return list(range(m))
    c = correlations(inputs)
    of = lambda i, j: c[min(i, j), max(i, j)]
    if policy == "exhaustive":
        def worth(order: tuple[int, ...]) -> float:
            return sum(max(of(i, j) for j in order[:n]) / n for n, i in enumerate(order) if n)

        return list(max(permutations(range(m)), key=lambda o: (worth(o), [-i for i in o])))
    first = max(c, key=lambda pair: (c[pair], -pair[0], -pair[1]))
    rest = sorted((i for i in range(m) if i not in first), key=lambda i: (-max(of(i, j) for j in first), i))
    return [*first, *rest]


def factors(stages: int, p: int | str | list[int], k: int = 20) -> list[int]:
    """Balancing factors per stage, lowest first.

    ``by_stage`` grows upwards, as a left child costs more the higher it sits.
    ``auto`` does the same for few answers; for many it stays at 2, since a large
    factor then reads the right side further than needed.
    """
    if p == "by_stage":
        return list(range(1, stages + 1))
    if p == "auto":
        return [min(i, 3) for i in range(1, stages + 1)] if k <= 20 else [min(i, 2) for i in range(1, stages + 1)]
    return [p] * stages if isinstance(p, int) else list(p)


def choose(inputs: list[DataFrame], k: int, combine: Combine, key_join: bool = True, stats: Stats | None = None) -> tuple[str, float]:
    """Algorithm and estimated share of the lists to read: ``best_first`` for other than key joins, ``naive`` for deep stops, else ``rounds``."""
    if not key_join:
        return "best_first", 1.0
    share = estimate_depth(inputs, k, combine, stats)
    return ("naive" if share > NAIVE_SHARE else "rounds"), share


def describe(node: Node, depth: int = 0) -> str:
    pad = "  " * depth
    if isinstance(node, Scan):
        return f"{pad}Scan {node.name}\n"
    label = {
        Join: lambda: f"RankJoin {node.combine.name} p={node.p} match={node.match}",
        Select: lambda: "Select key predicate",
        Keep: lambda: "Keep keys of a table",
        StopAfter: lambda: f"StopAfter {node.k}",
    }[type(node)]()
    return f"{pad}{label}\n" + "".join(describe(c, depth + 1) for c in node.children)


__all__ = ["choose", "correlations", "describe", "factors", "flatten", "leaves", "order_inputs", "push_select"]
