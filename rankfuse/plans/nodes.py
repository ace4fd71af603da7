"""Nodes of a rank plan.  A plan lowers to ordinary DataFrames, which Catalyst then optimises."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame

from ..functions.combine import Combine


@dataclass(frozen=True)
class Node:
    @property
    def children(self) -> tuple[Node, ...]:
        return ()


@dataclass(frozen=True)
class Scan(Node):
    """A ranked input (key, grade)."""

    df: DataFrame = field(compare=False)
    name: str = "input"


@dataclass(frozen=True)
class Join(Node):
    """Range-graded rank join of two or more children; ``p`` tuples of the right are read per tuple of the left."""

    parts: tuple[Node, ...]
    combine: Combine
    p: int = 1
    match: str = "outer"

    @property
    def children(self) -> tuple[Node, ...]:
        return self.parts


@dataclass(frozen=True)
class Select(Node):
    """A predicate on the key."""

    child: Node
    condition: Column = field(compare=False)

    @property
    def children(self) -> tuple[Node, ...]:
        return (self.child,)


@dataclass(frozen=True)
class Keep(Node):
    """Only objects whose key is in a table (a selection on other columns, as a semi-join)."""

    child: Node
    keys: DataFrame = field(compare=False)

    @property
    def children(self) -> tuple[Node, ...]:
        return (self.child,)


@dataclass(frozen=True)
class StopAfter(Node):
    child: Node
    k: int = 10

    @property
    def children(self) -> tuple[Node, ...]:
        return (self.child,)


def leaves(node: Node) -> list[Scan]:
    return [node] if isinstance(node, Scan) else [x for c in node.children for x in leaves(c)]
