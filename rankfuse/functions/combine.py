"""Monotone functions that combine the grades of one object.

``column`` builds the Catalyst expression, ``value`` computes the same for plain
numbers in the row-at-a-time tier.  A function that can be nested pairwise is
``decomposable`` and may run in a pipeline of binary operators; any monotone
function may run in a multi-way operator.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass
from functools import reduce
from itertools import product

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Combine:
    name: str
    column: Callable[[Sequence[Column]], Column]
    value: Callable[[Sequence[float]], float]
    decomposable: bool
    #: W and B sort the objects of one seen-mask alike (sum-like functions).
    strict: bool = False

    def pair(self, i: int) -> Combine:
        """The binary function of pipeline stage ``i`` (0 joins lists 0 and 1)."""
        if not self.decomposable:
            raise ValueError(f"{self.name} cannot be nested pairwise; use a multi-way operator")
        return self


def total() -> Combine:
    return Combine("sum", lambda c: reduce(lambda a, b: a + b, c), sum, True, True)


def weighted(weights: Sequence[int]) -> Combine:
    """Weighted sum; weights are non-negative, positive for all lists in strict mode."""
    if any(w < 0 for w in weights):
        raise ValueError("weights must not be negative")
    return Weighted("weighted", lambda c: reduce(lambda a, b: a + b, [x * F.lit(w) for x, w in zip(c, weights, strict=True)]), lambda v: sum(x * w for x, w in zip(v, weights, strict=True)), True, all(w > 0 for w in weights), tuple(weights))


@dataclass(frozen=True)
class Weighted(Combine):
    weights: tuple = ()

    def pair(self, i: int) -> Combine:
        return weighted((self.weights[0] if i == 0 else 1, self.weights[i + 1]))


def smallest() -> Combine:
    return Combine("min", lambda c: F.least(*c) if len(c) > 1 else c[0], min, True)


def largest() -> Combine:
    return Combine("max", lambda c: F.greatest(*c) if len(c) > 1 else c[0], max, True)


def times() -> Combine:
    return Combine("product", lambda c: reduce(lambda a, b: a * b, c), lambda v: reduce(lambda a, b: a * b, v), True)


def average() -> Combine:
    """Integer mean; not nestable, as a mean of means is another function."""
    return Combine("avg", lambda c: F.floor(reduce(lambda a, b: a + b, c) / F.lit(len(c))).cast("bigint"), lambda v: sum(v) // len(v), False)


def custom(name: str, column: Callable, value: Callable, decomposable: bool = False) -> Combine:
    return Combine(name, column, value, decomposable)


def check_monotone(c: Combine, m: int, values: Sequence[float] = (0, 1, 2, 5, 9)) -> bool:
    """Whether raising any one argument never lowers the result, on a grid."""
    for point in product(values, repeat=m):
        base = c.value(point)
        for i in range(m):
            for v in values:
                if v > point[i] and c.value((*point[:i], v, *point[i + 1 :])) < base:
                    return False
    return True


NAMED: dict[str, Callable[[], Combine]] = {"sum": total, "min": smallest, "max": largest, "product": times, "avg": average}


def resolve(c: str | Combine) -> Combine:
    return NAMED[c]() if isinstance(c, str) else c
