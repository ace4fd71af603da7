"""Counts of the row-at-a-time operators over long lists of integers.

``cursor`` defines the operators; this gives the same depths, edges and buffers for
the forms that the studies run over long lists with many equal grades: pipelines with
frozen ranges, pipelines of best-first joins on the key, and the multi-way join
(tests hold them against ``cursor``).  Keys are numbered in order, an object is its number.

A search hands its objects on one at a time and is asked only for what the stage above
reads.  A join with frozen ranges computes the steps at which its objects are reported for
all steps up to a horizon at once, which grows until the answers asked for are there.  All
pipelines over the first lists of one sequence share their stages: a stage knows its counts
at its answers and gives these answers to the stage above again.
"""

from __future__ import annotations

import math
from array import array
from collections.abc import Iterator, Sequence
from heapq import heappop, heappush

import numpy as np

BLOCK = 4096
#: Blocks of more states than this are moved as they are where only one tuple was read since.
SMALL = 4


class Numbered:
    """Lists in order (grade desc, key asc) with their keys as numbers 0..n-1 in order of the keys."""

    def __init__(self, lists: Sequence[tuple[np.ndarray, np.ndarray]]):
        every = np.concatenate([k for k, _ in lists])
        low, high = (int(every.min()), int(every.max())) if len(every) else (0, -1)
        if high - low < 4 * len(every):  # close keys are looked up
            met = np.zeros(high - low + 1, bool)
            met[every - low] = True
            number = (np.cumsum(met) - 1).astype(np.int32)
            self.n = int(met.sum())
            self.ids = [number[k - low] for k, _ in lists]
        else:
            every = np.unique(every)
            self.n = len(every)
            self.ids = [np.searchsorted(every, k).astype(np.int32) for k, _ in lists]
        self.grades = [g for _, g in lists]

    def unique(self) -> bool:
        return all(len(i) == 0 or np.bincount(i).max() == 1 for i in self.ids)

    def by_id(self, i: int) -> np.ndarray:
        out = np.zeros(self.n, np.int64)
        out[self.ids[i]] = self.grades[i]
        return out

    def rows(self, i: int) -> Iterator[tuple[int, int, int]]:
        for a in range(0, len(self.ids[i]), BLOCK):
            grades = self.grades[i][a : a + BLOCK].tolist()
            yield from zip(self.ids[i][a : a + BLOCK].tolist(), grades, grades, strict=True)


class Stage:
    """A join of a pipeline with its list.  ``now`` are its counts: read left, read right, largest buffer, whether the left ended."""

    def __init__(self, left: Stage | None, held: int = 0):
        self.left, self.now = left, (0, 0, held, False)
        self.before: list[tuple] = (left.before if left else []) + [self.now]  # counts before anything is asked for
        self.first: list[tuple] = []  # answers taken before the stage above asks
        self.then: list[list[tuple]] = []  # counts of all stages up to this one at these answers
        self.ended = False
        self.answers: Iterator[tuple[int, int, int]] = iter(())

    def ahead(self, k: int) -> None:
        """Take the first k answers (fewer at the end), which are given again to the stage above."""
        while len(self.first) < k and not self.ended:
            item = next(self.answers, None)
            if item is None:
                self.ended = True
            else:
                self.first.append(item)
                self.then.append(self.counts(math.inf))

    def handed(self) -> Iterator[tuple[int, int, int]]:
        yield from self.first
        yield from self.answers

    def counts(self, k: float) -> list[tuple]:
        """Counts of the stages up to this one, lowest first, once k answers were asked for: as they were if these were taken ahead, else as they are."""
        if k <= len(self.then):
            return self.then[int(k) - 1] if k else self.before
        return (self.left.counts(math.inf if self.now[3] else self.now[0]) if self.left else []) + [self.now]


def _ranged(stage: Stage, left: Iterator, ids: np.ndarray, by_id: np.ndarray, p: int, n: int, high: int, exact) -> Iterator[tuple[int, int, int]]:
    """Objects (number, worst, best) of a join with frozen ranges, ties in any order, ranges that overlap at the end resolved by ``exact``.

    What the left hands on and what the list holds come in order of their ranges, so of the
    objects met on one side the first is the best; those met on both sides keep their ranges.
    """
    right, grade = array("i", ids.tobytes()), array("q", by_id.tobytes())
    low, top = array("q", bytes(8 * n)), array("q", bytes(8 * n))
    met = bytearray(n)  # 1 left, 2 right, 4 handed on
    b1, nr = high + 1, len(right)
    b2 = b1 * n
    by_left: list[int] = []  # (-worst, -best, number) as one integer, met left alone
    by_worst: list[int] = []  # the same, met on both sides
    by_best: list[int] = []  # (-best, number), met on both sides
    first = second = 0  # places of the first and the next object met right alone
    read_left = read_right = waiting = most = 0
    left_bottom: float = math.inf
    right_bottom: float = math.inf
    left_done = right_done = False
    w_both = w_left = w_right = -1  # no worst grade of these kinds is higher
    while True:
        if not left_done:
            item = next(left, None)
            if item is None:
                left_done, left_bottom = True, 0
            else:
                i, w, b = item
                read_left += 1
                left_bottom = b
                low[i], top[i] = w, b
                s = met[i]
                met[i] = s | 1
                if s == 0:
                    waiting += 1
                    heappush(by_left, (high - w) * b2 + (high - b) * n + i)
                    if w > w_left:
                        w_left = w
                elif s == 2:
                    g = grade[i]
                    heappush(by_worst, (high - w - g) * b2 + (high - b - g) * n + i)
                    heappush(by_best, (high - b - g) * n + i)
                    if w + g > w_both:
                        w_both = w + g
        for _ in range(p):
            if read_right == nr:
                right_done, right_bottom = True, 0
                break
            i = right[read_right]
            read_right += 1
            right_bottom = g = grade[i]
            s = met[i]
            met[i] = s | 2
            if s == 0:
                waiting += 1
                if g > w_right:
                    w_right = g
            elif s == 1:
                w, b = low[i] + g, top[i] + g
                heappush(by_worst, (high - w) * b2 + (high - b) * n + i)
                heappush(by_best, (high - b) * n + i)
                if w > w_both:
                    w_both = w
        if waiting > most:
            most = waiting
        done = left_done and right_done
        theta = -1 if done else left_bottom + right_bottom
        while waiting and (w_both >= theta or w_left >= theta or w_right >= theta):
            while by_left and met[by_left[0] % n] != 1:
                heappop(by_left)
            while first < read_right and met[right[first]] != 2:
                first += 1
            w = w_both = w_left = w_right = -1
            kind = -1
            if by_worst:
                o = by_worst[0] % n
                w_both = w = low[o] + grade[o]
                b, kind = top[o] + grade[o], 2
            if by_left:
                i = by_left[0] % n
                w_left, b_left = low[i], top[i] + right_bottom
                if w_left > w or (w_left == w and (-b_left, i) < (-b, o)):
                    o, w, b, kind = i, w_left, b_left, 0
            if first < read_right:
                i = right[first]
                w_right = grade[i]
                b_right = w_right + left_bottom
                if w_right > w or (w_right == w and (-b_right, i) < (-b, o)):
                    o, w, b, kind = i, w_right, b_right, 1
            if w < theta or (kind != 0 and by_left and b_left > w) or (kind != 1 and first < read_right and b_right > w):
                break
            while by_best and met[by_best[0] % n] & 4:
                heappop(by_best)
            if kind == 2 and by_best[0] % n == o:
                mine = heappop(by_best)
                while by_best and met[by_best[0] % n] & 4:
                    heappop(by_best)
                if by_best and high - by_best[0] // n > w:
                    heappush(by_best, mine)
                    break
            elif by_best and high - by_best[0] // n > w:
                break
            if kind == 2:
                heappop(by_worst)
            elif kind == 0:
                mine = heappop(by_left)
                while by_left and met[by_left[0] % n] != 1:
                    heappop(by_left)
                if by_left and top[by_left[0] % n] + right_bottom > w:
                    heappush(by_left, mine)
                    break
            else:
                second = max(second, first + 1)
                while second < read_right and met[right[second]] != 2:
                    second += 1
                if second < read_right and grade[right[second]] + left_bottom > w:
                    break
            met[o] |= 4
            waiting -= 1
            stage.now = (read_left, read_right, most, left_done)
            yield o, w, b
        if done:
            stage.now = (read_left, read_right, most, left_done)
            if waiting:  # ranges that overlap for good
                kinds = np.frombuffer(bytes(met), np.uint8)
                rest = np.flatnonzero((kinds > 0) & (kinds < 4))
                total = exact()[rest]
                for at in np.lexsort((rest, -total)).tolist():
                    yield int(rest[at]), int(total[at]), int(total[at])
            return


NEVER = np.iinfo(np.int32).max
#: Steps of a join that are computed at first.
HORIZON = 1024


class Listed:
    """A list as the left input of a stage: its answers are its rows."""

    ended = True

    def __init__(self, ids: np.ndarray, grades: np.ndarray):
        self.ids, self.low, self.top = ids, grades, grades

    def __len__(self) -> int:
        return len(self.ids)

    def ahead(self, k: float, least: float | None = None) -> None:
        pass

    def counts(self, k: float) -> list[tuple]:
        return []


def _alone(other: np.ndarray, per_step: int, last: int) -> tuple[np.ndarray, np.ndarray]:
    """For each step 0..last the places of the first and the next tuple of an input that were read by then and not met on the other side.

    ``other`` has the step at which a tuple's object is read on the other side, for the tuples
    in order, ``per_step`` of them are read in a step; a place past the tuples read means none.
    """
    steps, n = np.arange(last + 1), len(other)
    if n == 0:
        return np.full(last + 1, NEVER), np.full(last + 1, NEVER)
    most = np.maximum.accumulate(other)
    first = np.searchsorted(most, steps, "right")
    # the next one lies before or at the next record of ``other``: a running maximum from record to record
    part = np.concatenate(([0], np.cumsum(np.concatenate(([True], most[1:] > most[:-1])))[:-1])).astype(np.int64)
    base = last + 2
    within = np.maximum.accumulate(part * base + np.minimum(other, last + 1))
    after = np.concatenate((part[1:], part[-1:] + 1))  # number of the part that begins behind a place
    at = np.minimum(first, n - 1)
    second = np.maximum(np.searchsorted(within, after[at] * base + steps, "right"), first + 1)
    read = np.minimum(steps * per_step, n)
    return np.where(first < read, first, NEVER), np.where(second < read, second, NEVER)


def _highest(start: np.ndarray, end: np.ndarray, values: np.ndarray, last: int) -> np.ndarray:
    """For each step 0..last the largest of the values whose steps start..end (end left out) hold it, -1 where there are none."""
    out = np.full(last + 1, -1, np.int64)
    size = np.frexp((end - start).astype(float))[1] - 1  # of two powers of two that cover the steps
    for j in range(int(size.max(initial=-1)), -1, -1):
        mine = np.flatnonzero(size == j)
        np.maximum.at(out, start[mine], values[mine])
        np.maximum.at(out, end[mine] - (1 << j), values[mine])
        if j:
            half = 1 << (j - 1)
            wide = out.copy()
            out[half:] = np.maximum(wide[half:], wide[:-half])
    return out


class Ranged:
    """A join with frozen ranges, ties in any order, ranges that overlap at the end resolved by ``exact``.

    Two facts make its reports computable for all steps at once.  What the left hands on comes
    in order of disjoint ranges, so the bound that an object has to reach (that of what was not
    read, of the first object met left alone and of the first met right alone) only falls.  The
    range of an object met on both sides, or whose missing grade can only be 0, stays as it is,
    so two of these that overlap when the upper one reaches the bound keep all below from being
    reported until the inputs end.  A step at which an object that was met on one side alone
    could go is the last that is taken from here: beyond it the join is run row by row.
    """

    def __init__(self, left: Listed | Ranged, ids: np.ndarray, by_id: np.ndarray, p: int, n: int, high: int, exact):
        self.left, self.right, self.grade, self.p, self.n, self.high, self.exact = left, ids, by_id, p, n, high, exact
        self.ended, self.horizon = False, 0
        self.ids = self.low = self.top = self.at = np.zeros(0, np.int64)  # answers and the steps at which they are given
        self.reads = self.rights = self.mosts = np.zeros(0, np.int64)  # counts at the steps
        self.left_end: float = math.inf  # step at which the end of the left is met
        self.stuck = bool((by_id < 0).any())
        self.rows: Iterator | None = None

    def __len__(self) -> int:
        return len(self.ids)

    def ahead(self, k: float, least: float | None = None) -> None:
        """Have the first k answers, fewer at the end; ``least`` of them do where more have to be found row by row."""
        while len(self) < k and not self.ended:
            if self.stuck:
                if len(self) < (k if least is None else least):
                    self._by_row(k if least is None else least)
                return
            self._until(max(2 * self.horizon, HORIZON, min(k, 2 * self.n)), 2 * self.horizon + 64)

    def counts(self, k: float) -> list[tuple]:
        """Counts (read left, read right, largest buffer, whether the left ended) of the stages up to this one, lowest first, once k answers were asked for."""
        if k == 0:
            return [*self.left.counts(0), (0, 0, 0, False)]
        self.ahead(k)
        at = int(self.at[int(k) - 1]) if k <= len(self) else len(self.reads) - 1
        over = at >= self.left_end
        now = (int(self.reads[at]), int(self.rights[at]), int(self.mosts[at]), over)
        return [*self.left.counts(math.inf if over else now[0]), now]

    def _until(self, asked: float, least: int) -> None:
        """Answers of the steps up to ``asked``, or some step from ``least`` on."""
        left, p, n, grade, nr = self.left, self.p, self.n, self.grade, len(self.right)
        left.ahead(asked, least)
        nl = len(left)
        self.left_end = nl + 1 if left.ended else math.inf
        last = int(min(asked, max(nl + 1, nr // p + 1))) if left.ended else int(min(asked, nl))
        done = left.ended and last == max(nl + 1, nr // p + 1)
        self.horizon = asked if left.ended else last
        steps = np.arange(last + 1)  # step 0: nothing was read
        nl, nr = min(nl, last), min(nr, last * p)
        lids, rids = left.ids[:nl], self.right[:nr]
        reads, rights = np.minimum(steps, nl), np.minimum(steps * p, nr)
        # steps at which an object is read, its range
        dl, dr = np.full(n, NEVER, np.int32), np.full(n, NEVER, np.int32)
        dl[lids] = np.arange(1, nl + 1)
        dr[rids] = np.arange(nr) // p + 1
        low, top = np.zeros(n, np.int64), np.zeros(n, np.int64)
        low[lids], top[lids] = left.low[:nl], left.top[:nl]
        # bottoms, 0 from the step that meets the end
        lb, rb = np.zeros(last + 1, np.int64), np.zeros(last + 1, np.int64)
        lb[1 : nl + 1] = left.top[:nl]
        whole = min(last, nr // p) if nr == len(self.right) else last
        rb[1 : whole + 1] = grade[rids[np.arange(1, whole + 1) * p - 1]]
        zl, zr = (int(z[0]) + 1 if len(z := np.flatnonzero(x[1:] == 0)) else NEVER for x in (lb, rb))
        bound = lb + rb
        bound[0] = self.high + 1
        if done:
            bound[last] = -1
        # what one side shows
        f1, s1 = _alone(dr[lids], 1, last)
        f2, s2 = _alone(dl[rids], p, last)
        f1[zr:] = s1[zr:] = NEVER  # met alone, but complete
        f2[zl:] = s2[zl:] = NEVER

        def of(values: np.ndarray, places: np.ndarray, more: np.ndarray) -> np.ndarray:
            return np.where(places < NEVER, values[np.minimum(places, len(values) - 1)] + more, -1) if len(values) else np.full(last + 1, -1)

        rights_grade = grade[rids]
        best1, best2 = of(left.top[:nl], f1, rb), of(rights_grade, f2, lb)
        alone1 = of(left.low[:nl], f1, np.int64(0)) >= np.maximum(np.maximum(bound, best2), of(left.top[:nl], s1, rb))
        alone2 = of(rights_grade, f2, np.int64(0)) >= np.maximum(np.maximum(bound, best1), of(rights_grade, s2, lb))
        single = np.maximum(np.where(alone1, of(left.low[:nl], f1, np.int64(0)), -1), np.where(alone2, of(rights_grade, f2, np.int64(0)), -1))
        del s1, s2, f1, f2, alone1, alone2
        bound = np.maximum(np.maximum(bound, best1), best2)
        if (bound[1:] > bound[:-1]).any():
            self.stuck = True
            return
        met = np.minimum(np.maximum(dl, dr), np.minimum(np.maximum(dl, zr), np.maximum(dr, zl)))
        seen = np.bincount(np.minimum(np.minimum(dl, dr), last + 1), minlength=last + 2)[: last + 1]
        o = np.flatnonzero(met <= last)
        w, b = low[o] + grade[o], top[o] + grade[o]
        at = np.maximum(met[o], np.searchsorted(-bound, -w, "left"))
        free = last + 1  # steps before it are certain
        if (single >= 0).any():  # it goes if no range of both grades that still waits reaches above
            waits = np.flatnonzero(met[o] < at)
            go = np.flatnonzero((single >= 0) & (single >= _highest(met[o[waits]], np.minimum(at[waits], last + 1), b[waits], last)))
            free = int(go[0]) if len(go) else free
        del dl, dr, low, top, met, single
        later = int(b[at > last].max(initial=-1))
        go = np.flatnonzero(at <= last)
        o, w, b, at = o[go], w[go], b[go], at[go]
        by = np.lexsort((-b, -w, at))  # ties in order of the numbers
        o, w, b, at = o[by], w[by], b[by], at[by]
        behind = np.maximum.accumulate(np.concatenate(([later], b[:0:-1])))[::-1] if len(b) else b
        held = np.flatnonzero(behind > w)
        given = int(held[0]) if len(held) else len(o)
        if len(held):
            free = last + 1 if at[given] < free else free  # nothing goes after it
        stays = len(held) > 0 and free > last
        given = min(given, int(np.searchsorted(at, free, "left")))
        o, w, b, at = o[:given], w[:given], b[:given], at[:given]
        gone = np.cumsum(np.bincount(at, minlength=last + 1))
        mosts = np.cumsum(seen)
        mosts[1:] -= gone[:-1]
        self.reads, self.rights, self.mosts = reads, rights, np.maximum.accumulate(mosts)
        if free > last and done:
            waits = np.ones(n, bool)
            waits[o] = False
            waits[np.setdiff1d(np.arange(n), np.union1d(lids, rids), assume_unique=True)] = False
            rest = np.flatnonzero(waits)
            if len(rest):  # ranges that overlap for good
                total = self.exact()[rest]
                by = np.argsort(-total, kind="stable")
                rest, total = rest[by], total[by]
                o, w, b, at = np.concatenate((o, rest)), np.concatenate((w, total)), np.concatenate((b, total)), np.concatenate((at, np.full(len(rest), last)))
            self.ended = True
        elif free <= last:
            self.stuck = True
        elif stays:
            self.horizon = 4 * n + 4  # it has to read everything
        self.ids, self.low, self.top, self.at = o, w, b, at

    def _by_row(self, k: float) -> None:
        """The first k answers, one at a time."""
        if self.rows is None:
            self.ids = self.low = self.top = self.at = np.zeros(0, np.int64)
            self.now = Stage(None)
            self.rows = _ranged(self.now, _one_by_one(self.left), self.right, self.grade, self.p, self.n, self.high, self.exact)
            self.log: list[tuple] = []
        got = []
        while len(self) + len(got) < k:
            item = next(self.rows, None)
            if item is None:
                self.ended = True
            else:
                got.append(item)
            self.log.append(self.now.now)
            if item is None:
                break
        if got:
            for name, more in zip(("ids", "low", "top"), zip(*got, strict=True), strict=True):
                setattr(self, name, np.concatenate((getattr(self, name), np.array(more, np.int64))))
            self.at = np.arange(len(self.ids))
        counts = np.array([c[:3] for c in self.log], np.int64)
        self.reads, self.rights, self.mosts = counts.T
        over = [i for i, c in enumerate(self.log) if c[3]]
        self.left_end = over[0] if over else math.inf


def _one_by_one(left: Listed | Ranged) -> Iterator[tuple[int, int, int]]:
    done = 0
    while True:
        left.ahead(done + 1)
        upto = min(len(left), done + BLOCK)
        if upto == done:
            return
        yield from zip(left.ids[done:upto].tolist(), left.low[done:upto].tolist(), left.top[done:upto].tolist(), strict=True)
        done = upto


def _searched(stage: Stage, left: Iterator, bounds: np.ndarray | None, ids: np.ndarray, by_id: np.ndarray, n: int) -> Iterator[tuple[int, int, int]]:
    """Objects (number, score, score) of a best-first search on the key, complete states first, moves passing over tuples read.

    A state with its left tuple waits at a place of the list under the bound of both grades;
    states of one bound are taken up in the order in which they came.  Those that came one after
    the other with equal left grades to one place are held as a block, which is moved at once.
    ``bounds`` are the grades of the left if it is a list, which shows them before a tuple is read.
    """
    nr = len(ids)
    if nr == 0 or (bounds is not None and len(bounds) == 0):
        return
    right, grade = array("i", ids.tobytes()), array("q", by_id.tobytes())
    place, block_of = array("i", [-1]) * n, array("i", [-1]) * n
    best_right = grade[right[0]]
    ends = None if bounds is None else len(bounds)
    levels: dict[int, list] = {}  # blocks [place, left grade, numbers, name] of each bound, in order
    heap: list[int] = []
    opening: float | None = math.inf if bounds is None else int(bounds[0]) + best_right  # bound of the state without tuples
    read_left = read = blocks = 0
    states = most = 1
    while True:
        if heap and (opening is None or -heap[0] >= opening):
            bound = -heap[0]
        elif opening is not None:
            item = next(left, None)
            if item is None:
                stage.now = (read_left, read, most, True)
                opening = None
                states -= 1
                continue
            i, w, _ = item
            read_left += 1
            u = w + best_right
            opening = u
            if ends is not None:
                opening = int(bounds[read_left]) + best_right if read_left < ends else None
            if opening is not None:
                states += 1
                if states > most:
                    most = states
            blocks += 1
            block_of[i] = blocks
            if u in levels:
                levels[u].append([0, w, [i], blocks])
            else:
                levels[u] = [[0, w, [i], blocks]]
                heappush(heap, -u)
            continue
        else:
            stage.now = (read_left, read, most, stage.now[3])
            return
        queue, at = levels[bound], 0
        while at < len(queue):
            block = queue[at]
            queue[at] = None
            at += 1
            q, w, members, name = block
            block[0] = -1  # nothing joins it any more
            if q == read:
                place[right[q]] = q
                read += 1
            key = right[q]
            if read < nr:
                g = grade[right[read]]
                u = w + g
            if read - q == 1 and len(members) > SMALL:
                hit = block_of[key] == name
                if read < nr:
                    to = levels.get(u)
                    block[0] = read
                    if to is None:
                        levels[u] = [block]
                        heappush(heap, -u)
                    elif to[-1] and to[-1][0] == read and to[-1][1] == w:
                        other = to[-1]
                        for i in members:
                            block_of[i] = other[3]
                        other[2].extend(members)
                    else:
                        to.append(block)
                    if hit and states + 1 > most:
                        most = states + 1
                else:
                    states -= len(members)
                if hit:
                    stage.now = (read_left, read, most, stage.now[3])
                    yield key, bound, bound
                continue
            for i in members:
                m = place[i]
                if m > q:
                    v, where = w + grade[i], m
                elif read < nr:
                    v, where = u, read
                else:
                    states -= 1
                    v = -1
                if v >= 0:
                    to = levels.get(v)
                    last = to[-1] if to else None
                    if last and last[0] == where and last[1] == w:
                        last[2].append(i)
                        block_of[i] = last[3]
                    else:
                        blocks += 1
                        block_of[i] = blocks
                        if to is None:
                            levels[v] = [[where, w, [i], blocks]]
                            heappush(heap, -v)
                        else:
                            to.append([where, w, [i], blocks])
                if m == q:
                    if v >= 0 and states + 1 > most:
                        most = states + 1
                    stage.now = (read_left, read, most, stage.now[3])
                    yield i, bound, bound
        del levels[bound]
        heappop(heap)


def _stages(op: str, x: Numbered, factors: Sequence[int]) -> Iterator[Stage | Ranged]:
    if op == "range":
        high = sum(int(g[0]) if len(g) else 0 for g in x.grades)
        below = Listed(x.ids[0], x.grades[0])
        for j in range(1, len(x.ids)):
            exact = lambda j=j: sum(x.by_id(i) for i in range(j + 1))
            below = Ranged(below, x.ids[j], x.by_id(j), factors[j - 1], x.n, high, exact)
            yield below
        return
    below = None
    for j in range(1, len(x.ids)):
        # a search holds its first state from the beginning
        stage = Stage(below, int(len(x.ids[j]) > 0 and (below is not None or len(x.ids[0]) > 0)))
        left = below.handed() if below else x.rows(0)
        stage.answers = _searched(stage, left, None if below else x.grades[0], x.ids[j], x.by_id(j), x.n)
        yield stage
        below = stage


def pipelines(op: str, x: Numbered, ms: Sequence[int], ks: Sequence[int], factors: Sequence[int]) -> dict[tuple[int, int], tuple[list[int], list[int], list[int]]]:
    """For each of ``ms``, the number of first lists, and each k: depths, largest buffers and edges."""
    out = {}
    for m, stage in enumerate(_stages(op, x, factors), 2):
        if m in ms:
            stage.ahead(max(ks))
            for k in ks:
                counts = stage.counts(k)
                out[m, k] = ([counts[0][0], *(c[1] for c in counts)], [c[2] for c in counts], [e for c in counts for e in c[:2]])
        if m == max(ms):
            return out
    return out


def multiway(x: Numbered, m: int, ks: Sequence[int]) -> dict[int, tuple[list[int], int]]:
    """Depths and largest buffer of the multi-way join of the first m lists for each k.

    Worst grades only rise with depth, best ones and the threshold only fall, so once
    k objects are settled they stay settled and the depth is found by bisection.
    """
    sizes = [len(i) for i in x.ids[:m]]
    place = np.full((m, x.n), np.iinfo(np.int32).max, np.int32)
    for i in range(m):
        place[i, x.ids[i]] = np.arange(sizes[i], dtype=np.int32)
    grades = np.stack([x.by_id(i) for i in range(m)])

    def settled(d: int, k: int) -> bool:
        if all(d > n for n in sizes):
            return True
        bottoms = [0 if d > n else int(g[d - 1]) for n, g in zip(sizes, x.grades, strict=False)]
        met = np.unique(np.concatenate([i[:d] for i in x.ids[:m]])) if d * 8 < x.n else np.flatnonzero((place < d).any(axis=0))
        if len(met) < k:
            return False
        worst, best = np.zeros(len(met), np.int64), np.zeros(len(met), np.int64)
        for i in range(m):
            seen = place[i, met] < d
            g = grades[i, met]
            worst += np.where(seen, g, 0)
            best += np.where(seen, g, bottoms[i])
        low = np.partition(worst, len(met) - k)[len(met) - k]
        if low < sum(bottoms) or best[worst < low].max(initial=-1) > low:
            return False
        tied = np.sort(best[worst == low])[::-1]
        free = k - np.count_nonzero(worst > low)
        return len(tied) <= free or tied[free] <= low

    out = {}
    for k in ks:
        below, d = 0, 1
        while not settled(d, k):
            below, d = d, min(2 * d, max(sizes) + 1)
        while d - below > 1:
            mid = (below + d) // 2
            below, d = (below, mid) if settled(mid, k) else (mid, d)
        out[k] = ([min(d, n) for n in sizes], int((place < d).any(axis=0).sum()))
    return out
