"""Row-at-a-time ranked joins that count what the paper's operators would read and hold.

These run inside one task (``traced`` wraps them in a grouped Arrow function, so
many queries run side by side).  They define the semantics of the bulk tier and
give exact access, depth and buffer counts.

Every cursor has ``next() -> Item | None``, ``bound()`` (no later item is graded
better) and ``exhausted``.
"""

from __future__ import annotations

import heapq
import math
from bisect import bisect_left, insort
from collections.abc import Callable, Iterable, Sequence
from dataclasses import dataclass
from itertools import count

import numpy as np

from ..functions.combine import Combine, total


class UnresolvedRange(RuntimeError):
    """Frozen ranges of exhausted inputs overlap, so the next object can't be told from them."""


class SearchLimit(RuntimeError):
    """A best-first search held more states than it was allowed."""


@dataclass(frozen=True)
class Item:
    key: object
    worst: float
    best: float
    depths: tuple[int, ...] = ()


class Columns(Sequence):
    """Rows of a list in order (grade desc, key asc), held in two columns of integers; a block of them at a time is taken out as it is read."""

    BLOCK = 4096

    def __init__(self, keys: np.ndarray, grades: np.ndarray):
        order = np.lexsort((keys, -grades))
        self._keys, self._grades = keys[order], grades[order]
        self._first, self._block = 0, []

    def __len__(self) -> int:
        return len(self._keys)

    def columns(self) -> tuple[np.ndarray, np.ndarray]:
        return self._keys, self._grades

    def __getitem__(self, i: int) -> tuple[int, int]:
        at = i - self._first
        if not 0 <= at < len(self._block):
            self._first = i - i % self.BLOCK
            part = slice(self._first, self._first + self.BLOCK)
            self._block = list(zip(self._keys[part].tolist(), self._grades[part].tolist(), strict=True))
            at = i - self._first
        return self._block[at]


class Source:
    """A list in order (grade desc, key asc)."""

    def __init__(self, rows: Iterable[tuple[object, float]], floor: float = 0):
        self.rows = rows if isinstance(rows, Columns) else sorted(rows, key=lambda r: (-r[1], r[0]))
        if len(self.rows) and self.rows[len(self.rows) - 1][1] < floor:
            raise ValueError(f"a grade is below {floor}")
        self.floor = floor
        self.depth = 0
        self.exhausted = False

    def next(self) -> Item | None:
        if self.depth >= len(self.rows):
            self.exhausted = True  # learned by a read that returns nothing
            return None
        key, grade = self.rows[self.depth]
        self.depth += 1
        return Item(key, grade, grade)

    def bound(self) -> float:
        if self.exhausted:
            return self.floor
        return self.rows[self.depth - 1][1] if self.depth else math.inf

    def peek(self) -> float | None:
        """Grade of the next tuple, which an index shows before the tuple is read; None at the end."""
        return self.rows[self.depth][1] if self.depth < len(self.rows) else None

    def range_of(self, key):
        return None

    def accesses(self) -> list[int]:
        return [self.depth]

    def buffers(self) -> list[int]:
        return []


class RangeRankJoin:
    """Binary incremental join of two ranked inputs whose objects carry a grade range.

    ``p`` right tuples are read per left tuple.  ``ranges``: ``frozen`` takes a
    child's range as it was handed over, ``live`` looks up what the child knows
    by now, ``exact`` hands objects on only when their range is a point.  ``ties``:
    ``canonical`` reports by (score desc, key asc), ``any`` as soon as nothing
    can be better.  ``report``: ``complete`` waits until an object was met on both sides.
    ``unresolved``: what happens once all inputs are used up and frozen ranges still overlap,
    ``raise`` gives UnresolvedRange, ``resolve`` takes the exact grades, which the joins below
    know by then without another access (``resolved`` counts these objects).
    """

    def __init__(self, left, right, combine: Combine | None = None, p: int = 1, ranges: str = "live", ties: str = "canonical", report: str = "any", bottom: str = "best", floor: float = 0, unresolved: str = "raise"):
        self.left, self.right, self.t = left, right, (combine or total()).value
        self.p, self.ranges, self.ties, self.report, self.bottom, self.floor = p, ranges, ties, report, bottom, floor
        self.seen: dict[object, list] = {}  # [left worst, left best, right worst, right best], None where not met
        self.waiting: set = set()
        self.left_bottom = self.right_bottom = math.inf
        self.exhausted = False
        self.reads = [0, 0]
        self.max_buffer = 0
        self.last_bound = math.inf
        self.reported = 0
        self.unresolved, self.resolved = unresolved, 0
        self.changes = 0
        self._kept_bottoms: tuple = (-1, None)
        self._hopes: list = []  # heap of (-highest worst grade an object can have by what was read, key)
        self._hope: dict[object, float] = {}
        self._blockers: tuple = ()  # the two objects of the highest best grades at the last scan
        # with a strict function and ranges that stay, objects met on the same sides keep their order,
        # so heaps give the best of each kind and the buffer is never scanned
        nested = isinstance(left, RangeRankJoin) or isinstance(right, RangeRankJoin)
        self._kept = (combine or total()).strict and (ranges == "frozen" or (ranges == "live" and not nested))
        self._by_worst: list[list] = [[], [], []]  # met left, right, on both sides
        self._by_best: list[list] = [[], [], []]

    # -- knowledge -------------------------------------------------------

    def _left_range(self, key, v):
        if v[0] is None:
            return None
        if self.ranges != "frozen":
            now = self.left.range_of(key)
            if now is not None:
                return now
        return v[0], v[1]

    def version(self) -> int:
        """Changes whenever anything below or here does."""
        return self.changes + sum(x.version() if isinstance(x, RangeRankJoin) else 0 for x in (self.left, self.right))

    def _bottoms(self) -> tuple[float, float]:
        now = self.version()
        if self._kept_bottoms[0] != now:
            self._kept_bottoms = (now, self._find_bottoms())
        return self._kept_bottoms[1]

    def _find_bottoms(self) -> tuple[float, float]:
        low = self.floor if self.left.exhausted else self.left_bottom
        return low, self.floor if self.right.exhausted else self.right_bottom

    def range_of(self, key):
        """What is known of an object by now, in total."""
        v = self.seen.get(key)
        if v is None:
            return None
        return self._bounds(key, v, *self._bottoms())

    def _bounds(self, key, v, lb, rb):
        left = self._left_range(key, v)
        lw, lx = left if left else (self.floor, lb)
        rw, rx = (v[2], v[3]) if v[2] is not None else (self.floor, rb)
        if math.isinf(lx) or math.isinf(rx):
            return self.t((lw, rw)), math.inf
        return self.t((lw, rw)), self.t((lx, rx))

    def threshold(self) -> float:
        lb, rb = self._bottoms()
        return math.inf if math.isinf(lb) or math.isinf(rb) else self.t((lb, rb))

    def bound(self) -> float:
        return self.floor if self.exhausted else self.last_bound

    def _blocked(self, lb: float, rb: float) -> bool:
        """Whether the objects that stood in the way at the last scan still do, so that another scan is spared."""
        if len(self._blockers) < 2 or not all(k in self.waiting for k in self._blockers):
            return False
        first, second = (self._bounds(k, self.seen[k], lb, rb)[1] for k in self._blockers)
        return first > -self._hopes[0][0] and second > self._hope[self._blockers[0]]

    # -- work ------------------------------------------------------------

    def _take(self, side: int) -> None:
        child = self.left if side == 0 else self.right
        item = child.next()
        self.changes += 1
        if item is None:
            return
        self.reads[side] += 1
        if side == 0:
            self.left_bottom = min(self.left_bottom, item.worst if self.bottom == "worst" else item.best)
        else:
            self.right_bottom = min(self.right_bottom, item.best)
        v = self.seen.get(item.key)
        if v is None:
            v = self.seen[item.key] = [None] * 4
            self.waiting.add(item.key)
        elif v[2 * side] is not None:
            raise ValueError(f"key {item.key!r} occurs twice in an input")
        v[2 * side], v[2 * side + 1] = item.worst, item.best
        if item.key in self.waiting and self._kept:
            kind = self._kind(v)
            w, b = (v[0], v[1]) if kind == 0 else (v[2], v[3]) if kind == 1 else (self.t((v[0], v[2])), self.t((v[1], v[3])))
            heapq.heappush(self._by_worst[kind], (-w, -b, item.key))
            heapq.heappush(self._by_best[kind], (-b, item.key))
        elif item.key in self.waiting:
            hope = self.t((self.floor if v[1] is None else v[1], self.floor if v[3] is None else v[3]))
            self._hope[item.key] = hope
            heapq.heappush(self._hopes, (-hope, item.key))

    def _hopeless(self, top: float, strict: bool) -> bool:
        """Whether no waiting object can reach the threshold; spares the scan of the buffer."""
        while self._hopes and (self._hopes[0][1] not in self.waiting or -self._hopes[0][0] != self._hope[self._hopes[0][1]]):
            heapq.heappop(self._hopes)
        return not self._hopes or -self._hopes[0][0] < top or (strict and -self._hopes[0][0] == top)

    @staticmethod
    def _kind(v: list) -> int:
        return 2 if None not in v else 0 if v[2] is None else 1

    def _first(self, heap: list, kind: int, but=None):
        """Key on top of a heap, entries of objects that moved on being dropped; ``but`` is passed over."""
        put_back = None
        while heap:
            key = heap[0][-1]
            if key not in self.waiting or self._kind(self.seen[key]) != kind:
                heapq.heappop(heap)
            elif key == but and put_back is None:
                put_back = heapq.heappop(heap)
            else:
                break
        found = heap[0][-1] if heap else None
        if put_back is not None:
            heapq.heappush(heap, put_back)
        return found

    def _from_heaps(self, done: bool) -> Item | None:
        lb, rb = self._bottoms()
        strict = self.ties == "canonical"
        kinds = (0, 1, 2) if self.report == "any" or done else (2,)
        ready = [k for i in kinds if (k := self._first(self._by_worst[i], i)) is not None]
        if not ready:
            return None
        bounds = {k: self._bounds(k, self.seen[k], lb, rb) for k in ready}
        o = min(ready, key=lambda k: (-bounds[k][0], -bounds[k][1], k))
        w, b = bounds[o]
        top = -math.inf if done else self.threshold()
        if w < top or (strict and w == top and not done):
            return None
        for i in range(3):
            k = self._first(self._by_best[i], i, o)
            if k is not None:
                other = self._bounds(k, self.seen[k], lb, rb)[1]
                if other > w or (strict and other == w and k < o):
                    return None
        return Item(o, w, b, (self.reads[0], self.reads[1]))

    def _reportable(self) -> Item | None:
        if not self.waiting:
            return None
        if self._kept:
            return self._from_heaps(self.left.exhausted and self.right.exhausted)
        lb, rb = self._bottoms()
        done = self.left.exhausted and self.right.exhausted
        top = -math.inf if done else self.threshold()
        strict = self.ties == "canonical"
        if not done and (self._hopeless(top, strict) or self._blocked(lb, rb)):
            return None
        worst = {k: self._bounds(k, self.seen[k], lb, rb) for k in self.waiting}
        self._blockers = tuple(heapq.nlargest(2, worst, key=lambda k: worst[k][1]))
        ready = [k for k in worst if self.report == "any" or done or None not in self.seen[k]]
        if self.ranges == "exact":
            ready = [k for k in ready if worst[k][0] == worst[k][1]]
        if not ready:
            return None
        o = min(ready, key=lambda k: (-worst[k][0], -worst[k][1], k))
        w, b = worst[o]
        if w < top or (strict and w == top and not done):
            return None
        for k, (_, other) in worst.items():
            if k != o and (other > w or (strict and other == w and k < o)):
                return None
        return Item(o, w, b, (self.reads[0], self.reads[1]))

    def _exact(self, key) -> tuple[float, float]:
        """Grades of an object on both sides, once all inputs are used up."""
        v = self.seen.get(key, (None,) * 4)
        met = ((self.left, v[0]), (self.right, v[2]))
        return tuple(x.t(x._exact(key)) if isinstance(x, RangeRankJoin) else self.floor if grade is None else grade for x, grade in met)

    def _resolve(self) -> None:
        """Points in place of the ranges of all objects that wait."""
        self.resolved = len(self.waiting)
        self._by_worst, self._by_best = [[], [], []], [[], [], []]
        for key in self.waiting:
            v = self.seen[key]
            left, right = self._exact(key)
            v[:] = [left, left, right, right]
            grade = self.t((left, right))
            heapq.heappush(self._by_worst[2], (-grade, -grade, key))
            heapq.heappush(self._by_best[2], (-grade, key))
        self.changes += 1

    def next(self) -> Item | None:
        while True:
            found = self._reportable()
            if found:
                self.waiting.discard(found.key)
                self.changes += 1
                self.last_bound = found.best
                self.reported += 1
                return found
            if self.left.exhausted and self.right.exhausted:
                if not self.waiting:
                    self.exhausted = True
                    return None
                if self.ranges == "frozen" and self.unresolved == "resolve" and not self.resolved:
                    self._resolve()
                    continue
                if self.ranges == "frozen":
                    raise UnresolvedRange(f"{len(self.waiting)} objects have ranges that overlap for good")
                raise AssertionError("live ranges of exhausted inputs are points")
            if not self.left.exhausted:
                self._take(0)
            for _ in range(self.p):
                if not self.right.exhausted:
                    self._take(1)
            self.max_buffer = max(self.max_buffer, len(self.waiting))

    def accesses(self) -> list[int]:
        return self.left.accesses() + self.right.accesses()

    def buffers(self) -> list[int]:
        """Largest buffer of each operator, lowest first."""
        return self.left.buffers() + self.right.buffers() + [self.max_buffer]

    def edges(self) -> list[int]:
        """Tuples requested over each edge, lowest operator first."""
        below = self.left.edges() if isinstance(self.left, RangeRankJoin) else []
        more = self.right.edges() if isinstance(self.right, RangeRankJoin) else []
        return below + more + list(self.reads)


class _Lazy:
    """An input that can be read again at any place."""

    def __init__(self, source):
        self.source, self.rows = source, []
        self.place: dict = {}  # where each key was read first

    def at(self, i: int) -> Item | None:
        while len(self.rows) <= i:
            item = self.source.next()
            if item is None:
                return None
            self.place.setdefault(item.key, len(self.rows))
            self.rows.append(item)
        return self.rows[i]

    def after(self, i: int, key) -> int:
        """The next place past i that may hold the key, other places read so far being passed over."""
        q = self.place.get(key, -1)
        return q if q > i else max(i + 1, len(self.rows))

    def best(self, i: int) -> float:
        """Bound for the item at place i, without reading; -inf if there is none."""
        if i < len(self.rows):
            return self.rows[i].best
        if hasattr(self.source, "peek"):
            grade = self.source.peek()
            return -math.inf if grade is None else grade
        if self.source.exhausted:
            return -math.inf
        return self.rows[-1].best if self.rows else math.inf


class BestFirst:
    """Best-first search over combinations of m inputs under any join condition; scores are exact.

    ``on(keys)`` judges a full or partial list of keys (None where open).  A state has a
    place in every input and says which inputs are assigned; the state with the
    highest bound is expanded into the assignment of one open input's tuple and the
    move to its next tuple.  ``next_var`` chooses that input: ``given`` takes the first open
    one, ``read`` one whose tuple has been read already if there is any, ``deepest`` the one
    read furthest.  With ``pass_over``, on keys, which are unique in an input, a move passes
    over the tuples read so far that have another key: these states would be taken up and
    put back one by one.  Answers and accesses stay, but fewer states are held, so buffers
    are those of the search as it stands only without it.  More than ``max_states``
    expansions, if given, end the search with SearchLimit.
    """

    def __init__(self, inputs: Sequence, on: Callable[[tuple], bool] | None = None, combine: Combine | None = None, tie: str = "complete_first", max_states: int | None = None, next_var: str = "given", pass_over: bool = False):
        self.left_to_do = math.inf if max_states is None else max_states
        self.inputs = [_Lazy(x) for x in inputs]
        self.on = on or (lambda keys: len({k for k in keys if k is not None}) == 1)
        self.pass_over = pass_over and on is None
        self.t = (combine or total()).value
        self.tie = {"complete_first": 1, "complete_last": -1}[tie]
        self.next_var = next_var
        self.order = count()
        self.heap: list = []
        self.max_buffer = 0
        self.expanded = 0
        self.exhausted = False
        self.last = math.inf
        m = len(self.inputs)
        self._push((0,) * m, (False,) * m)

    def _push(self, places: tuple, assigned: tuple) -> None:
        grades = [x.rows[i].worst if done else x.best(i) for x, i, done in zip(self.inputs, places, assigned, strict=True)]
        if -math.inf in grades:
            return
        upper = math.inf if math.inf in grades else self.t(tuple(grades))
        keys = self._keys(places, assigned) if all(assigned) else ()
        heapq.heappush(self.heap, (-upper, -self.tie * sum(assigned), keys, next(self.order), places, assigned))
        self.max_buffer = max(self.max_buffer, len(self.heap))

    def _keys(self, places: tuple, assigned: tuple) -> tuple:
        return tuple(x.rows[i].key if done else None for x, i, done in zip(self.inputs, places, assigned, strict=True))

    def _choose(self, places: tuple, assigned: tuple) -> int:
        open_ = [v for v, done in enumerate(assigned) if not done]
        if self.next_var == "read":
            return next((v for v in open_ if places[v] < len(self.inputs[v].rows)), open_[0])
        if self.next_var == "deepest":
            return max(open_, key=lambda v: (len(self.inputs[v].rows) - places[v], -v))
        return open_[0]

    def next(self) -> Item | None:
        while self.heap:
            upper, _, keys, _, places, assigned = heapq.heappop(self.heap)
            self.left_to_do -= 1
            self.expanded += 1
            if self.left_to_do < 0:
                raise SearchLimit("too many states")
            if all(assigned):
                self.last = -upper
                return Item(keys, -upper, -upper)
            v = self._choose(places, assigned)
            if self.inputs[v].at(places[v]) is None:
                continue
            now = (*assigned[:v], True, *assigned[v + 1 :])
            if not any(assigned) or self.on(self._keys(places, now)):
                self._push(places, now)
            after = places[v] + 1
            if self.pass_over and any(assigned):
                after = self.inputs[v].after(places[v], next(k for k in self._keys(places, assigned) if k is not None))
            self._push((*places[:v], after, *places[v + 1 :]), assigned)
        self.exhausted = True
        return None

    def bound(self) -> float:
        return self.last

    def range_of(self, key):
        return None

    def accesses(self) -> list[int]:
        out: list[int] = []
        for x in self.inputs:
            out += x.source.accesses()
        return out

    def buffers(self) -> list[int]:
        out: list[int] = []
        for x in self.inputs:
            out += x.source.buffers()
        return [*out, self.max_buffer]


class SameKey:
    """Key equality for pipelined best-first joins: the left child's items are tuples of equal keys."""

    def __init__(self, child):
        self.child = child

    def next(self):
        item = self.child.next()
        return item and Item(item.key[0], item.worst, item.best)

    @property
    def exhausted(self):
        return self.child.exhausted

    def accesses(self):
        return self.child.accesses()

    def buffers(self):
        return self.child.buffers()

    def bound(self):
        return self.child.bound()

    def range_of(self, key):
        return None


class MultiWay:
    """m inputs read in parallel to equal depth (not pipelined): top k with their ranges."""

    def __init__(self, inputs: Sequence[Source], combine: Combine | None = None, ties: str = "any", need: str = "any"):
        self.inputs, self.ties, self.need = list(inputs), ties, need
        self.t, strict = (combine or total()).value, (combine or total()).strict
        self.known: dict[object, list] = {}
        self.max_buffer = 0
        self._most = 0
        self._ready: list = []  # (-worst, key) of the best objects that may be reported, in order, ``_most`` of them
        self._rival = None  # an object outside the k best that stood in the way at the last scan
        # with a strict function objects met in the same lists keep their order, so a heap of each kind shows
        # what stands in the way and the buffer is scanned only for the answer
        self._by_kind: dict[int, list] | None = {} if strict and ties == "any" and need == "any" else None

    def _worst(self, v: list) -> float:
        return self.t(tuple(0 if g is None else g for g in v))

    def _best(self, v: list, bottoms: Sequence[float]) -> float:
        return self.t(tuple(b if g is None else g for g, b in zip(v, bottoms, strict=True)))

    def _read(self) -> None:
        m = len(self.inputs)
        for i, x in enumerate(self.inputs):
            item = x.next()
            if item:
                v = self.known.setdefault(item.key, [None] * m)
                if self.need == "any" and any(g is not None for g in v):
                    old = (-self._worst(v), item.key)
                    at = bisect_left(self._ready, old)
                    if at < len(self._ready) and self._ready[at] == old:
                        del self._ready[at]
                v[i] = item.worst
                if self.need == "any" or None not in v:
                    insort(self._ready, (-self._worst(v), item.key))
                    del self._ready[self._most :]
                if self._by_kind is not None:
                    heapq.heappush(self._by_kind.setdefault(self._kind(v), []), (-self._worst(v), item.key))
        self.max_buffer = max(self.max_buffer, len(self.known))

    @staticmethod
    def _kind(v: list) -> int:
        return sum(1 << i for i, g in enumerate(v) if g is not None)

    def _blocked(self, k: int, low: float, bottoms: Sequence[float]) -> bool:
        """Whether an object outside the k best may still be better than ``low``, the k-th worst grade."""
        places = k - bisect_left(self._ready, (-low,))  # for objects of the worst grade low
        for kind, heap in self._by_kind.items():
            if kind == (1 << len(self.inputs)) - 1:
                continue  # known in full, so not better than low unless among the best
            aside, found = [], False
            while heap:
                worst, key = heap[0]
                v = self.known[key]
                if self._kind(v) != kind:
                    heapq.heappop(heap)
                elif self._best(v, bottoms) <= low:
                    break
                elif -worst >= low:
                    places -= -worst == low
                    aside.append(heapq.heappop(heap))
                    if places < 0:
                        found = True
                        break
                else:
                    found = True
                    break
            for entry in aside:
                heapq.heappush(heap, entry)
            if found:
                return True
        return False

    def top(self, k: int) -> list[Item]:
        if k > self._most:
            self._most = k
            self._ready = heapq.nsmallest(k, ((-self._worst(v), q) for q, v in self.known.items() if self.need == "any" or None not in v))
        while True:
            self._read()
            bottoms = [x.bound() for x in self.inputs]
            done = all(x.exhausted for x in self.inputs)
            theta = self.t(tuple(bottoms))
            if not done:
                if len(self._ready) < k:
                    continue
                low = -self._ready[k - 1][0]
                if low < theta or (self.ties != "any" and low == theta):
                    continue
                if self._by_kind is not None and self._blocked(k, low, bottoms):
                    continue
                v = self.known.get(self._rival)
                if v is not None and self._by_kind is None and self._best(v, bottoms) > low and (self._worst(v) < low or (self.need != "any" and None in v)):
                    continue
            ranges = {key: (self._worst(v), self._best(v, bottoms)) for key, v in self.known.items()}
            ready = [q for q, v in self.known.items() if self.need == "any" or done or None not in v]
            best = sorted(ready, key=lambda q: (-ranges[q][0], -ranges[q][1], q))[:k]
            if done:
                return [Item(q, *ranges[q]) for q in best]
            chosen = set(best)
            self._rival = max((q for q in ranges if q not in chosen), key=lambda q: ranges[q][1], default=None)
            others = ranges[self._rival][1] if self._rival is not None else -math.inf
            limit = max(others, theta)
            if low >= limit if self.ties == "any" else low > limit:
                return [Item(q, *ranges[q]) for q in best]

    def accesses(self) -> list[int]:
        return [x.depth for x in self.inputs]


def pipeline(inputs: Sequence, combine: Combine | None = None, p: int | str | Sequence[int] = 1, **how) -> RangeRankJoin:
    """Left-deep pipeline; ``p`` is one factor, one per stage, or ``by_stage`` (1, 2, 3, ...)."""
    stages = len(inputs) - 1
    factors = list(range(1, stages + 1)) if p == "by_stage" else [p] * stages if isinstance(p, int) else list(p)
    c = combine or total()
    top = inputs[0]
    for i in range(stages):
        top = RangeRankJoin(top, inputs[i + 1], c.pair(i), p=factors[i], **how)
    return top


def best_first_pipeline(inputs: Sequence, combine: Combine | None = None, tie: str = "complete_first", max_states: int | None = None, next_var: str = "given") -> SameKey:
    """Left-deep pipeline of binary best-first joins on the key, moves passing over tuples read."""
    c = combine or total()
    top = inputs[0]
    for i in range(len(inputs) - 1):
        top = SameKey(BestFirst([top, inputs[i + 1]], combine=c.pair(i), tie=tie, max_states=max_states, next_var=next_var, pass_over=True))
    return top


def stop_after(cursor, k: int) -> list[Item]:
    out = []
    while len(out) < k:
        item = cursor.next()
        if item is None:
            break
        out.append(item)
    return out


# algorithms with random access -------------------------------------------


def threshold_algorithm(inputs: Sequence[Source], k: int, combine: Combine | None = None, step: str = "round_robin") -> tuple[list[Item], list[int], int]:
    """Top k, sorted accesses per list and random accesses.

    ``step``: ``round_robin`` reads all lists in turn, ``fixed`` does the same in the given
    order testing after each read, ``steepest`` reads the list whose grades fell fastest.
    """
    t = (combine or total()).value
    m = len(inputs)
    full = [dict(x.rows) for x in inputs]
    scores: dict = {}
    random_reads = 0
    last = [x.rows[0][1] if x.rows else 0 for x in inputs]
    fall = [math.inf] * m

    def read(i) -> bool:
        nonlocal random_reads
        item = inputs[i].next()
        if item is None:
            fall[i] = -1
            return False
        fall[i] = last[i] - item.worst if inputs[i].depth > 1 else math.inf
        last[i] = item.worst
        if item.key not in scores:
            scores[item.key] = t(tuple(f.get(item.key, 0) for f in full))
            random_reads += m - 1
        return True

    def stop() -> bool:
        bottoms = [x.bound() for x in inputs]
        if any(math.isinf(b) for b in bottoms) or len(scores) < k:
            return False
        return heapq.nlargest(k, scores.values())[-1] >= t(tuple(bottoms))

    while not all(x.exhausted for x in inputs):
        if step == "steepest":
            read(max(range(m), key=lambda i: (fall[i], -i)))
            if stop():
                break
        elif step == "fixed":
            if any(read(i) is not None and stop() for i in range(m)):
                break
        else:
            for i in range(m):
                read(i)
            if stop():
                break
    best = sorted(scores, key=lambda q: (-scores[q], q))[:k]
    return [Item(q, scores[q], scores[q]) for q in best], [x.depth for x in inputs], random_reads


def first_algorithm(inputs: Sequence[Source], k: int, combine: Combine | None = None) -> tuple[list[Item], list[int], int]:
    """Read in parallel until k objects were met in every list, then look up all that were met."""
    t = (combine or total()).value
    full = [dict(x.rows) for x in inputs]
    met: dict = {}
    while not all(x.exhausted for x in inputs):
        for i, x in enumerate(inputs):
            item = x.next()
            if item:
                met.setdefault(item.key, set()).add(i)
        if sum(len(s) == len(inputs) for s in met.values()) >= k:
            break
    looked = sum(len(inputs) - len(s) for s in met.values())
    scores = {q: t(tuple(f.get(q, 0) for f in full)) for q in met}
    best = sorted(scores, key=lambda q: (-scores[q], q))[:k]
    return [Item(q, scores[q], scores[q]) for q in best], [x.depth for x in inputs], looked


def combined_algorithm(inputs: Sequence[Source], k: int, combine: Combine | None = None, h: int = 5) -> tuple[list[Item], list[int], int]:
    """Parallel reads; every ``h`` steps the incomplete object of the highest bound is looked up."""
    t = (combine or total()).value
    m = len(inputs)
    full = [dict(x.rows) for x in inputs]
    known: dict = {}
    looked = steps = 0
    while True:
        steps += 1
        for i, x in enumerate(inputs):
            item = x.next()
            if item:
                known.setdefault(item.key, [None] * m)[i] = item.worst
        bottoms = [x.bound() for x in inputs]
        best_of = lambda v: t(tuple(b if g is None else g for g, b in zip(v, bottoms, strict=True)))
        if steps % h == 0:
            part = [q for q, v in known.items() if None in v]
            if part:
                q = min(part, key=lambda o: (-best_of(known[o]), o))
                looked += known[q].count(None)
                known[q] = [f.get(q, 0) for f in full]
        worst = {q: t(tuple(g or 0 for g in v)) for q, v in known.items()}
        best = sorted(worst, key=lambda q: (-worst[q], -best_of(known[q]), q))[:k]
        done = all(x.exhausted for x in inputs)
        chosen = set(best)
        limit = max([t(tuple(bottoms)), *(best_of(v) for q, v in known.items() if q not in chosen)])
        if done or (len(best) == k and worst[best[-1]] >= limit):
            return [Item(q, worst[q], best_of(known[q])) for q in best], [x.depth for x in inputs], looked
