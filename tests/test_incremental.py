"""Incremental joins over tables and the exact-depth baselines, against the row-at-a-time operators."""

import random

import pytest

from rankfuse import api
from rankfuse.operators import baselines, bulk, incremental
from rankfuse.operators import cursor as C
from rankfuse.plans import rules


def rows(m=3, n=40, seed=1, spread=12):
    rng = random.Random(seed)
    return [[(i, max(0, 10 * (n - i) + rng.randint(0, 10 * spread) * 10 + j)) for i in range(n)] for j in range(m)]


def frames(spark, lists):
    return baselines.ranked([spark.createDataFrame(r, "key bigint, grade bigint").coalesce(1) for r in lists])


@pytest.mark.parametrize("p", [1, 2])
def test_edges_and_ranges_equal_the_cursor(spark, p):
    x = rows(3, 14, 2, 2)
    want = C.pipeline([C.Source(r) for r in x], p=[1, p], ranges="frozen", ties="any")
    items = C.stop_after(want, 2)
    got = api.rank_pipeline(frames(spark, x), p=[1, p], literal=True, ties="any", step=1, growth=0).open()
    table = got.take(2).orderBy("pos").collect()
    assert [(r["key"], r["worst"], r["best"]) for r in table] == [(i.key, i.worst, i.best) for i in items]
    assert got.edges() == want.edges() and got.accesses() == want.accesses()


@pytest.mark.parametrize("how", [{}, {"ranges": "live", "report": "complete"}, {"ranges": "exact", "bottom": "worst"}])
def test_batches_read_only_what_is_new(spark, how):
    x = rows(3, 60, 3)
    f = frames(spark, x)
    frame = api.rank_pipeline(f, p=2, literal=True, step=8, **how)
    want = [tuple(r) for r in bulk.naive(f, 8).collect()]
    first = sorted(map(tuple, frame.next_batch(4).collect()))
    before = [list(s.reads) for s in frame.stream.lists()]
    assert first + sorted(map(tuple, frame.next_batch(4).collect())) == want
    for old, source in zip(before, frame.stream.lists(), strict=True):
        assert source.reads[: len(old)] == old
        ends = [0, *(b for _, b in source.reads)]
        assert [a for a, _ in source.reads] == [e + 1 for e in ends[:-1]]  # every rank is read once


def test_end_of_lists_and_fallback(spark):
    x = rows(3, 12, 4)
    x[1] = x[1][:7]  # objects that a list lacks
    f = frames(spark, x)
    stream = api.rank_pipeline(f, literal=True).open()
    got = [tuple(r) for r in stream.answers(50).orderBy("rank_out").collect()]
    assert got == [tuple(r) for r in bulk.naive(f, 50).collect()] and stream.exhausted
    assert stream.answers(5).collect() == []
    inner = api.rank_pipeline(f, match="inner", literal=True).next_batch(50)
    assert sorted(map(tuple, inner.collect())) == [tuple(r) for r in bulk.naive(f, 50, match="inner").collect()]
    none = frames(spark, [[]])[0]
    empty = spark.createDataFrame([], "key bigint, grade bigint, rank bigint")
    assert api.range_rank_join(empty, empty).next_batch(3).collect() == [] and none.count() == 0


def test_ranges_that_overlap_for_good_are_resolved(spark):
    x = [[(0, 2), (1, 9), (2, 1)], [(0, 4), (1, 1), (2, 7)], [(0, 7), (1, 7), (2, 6)]]
    with pytest.raises(C.UnresolvedRange):
        C.stop_after(C.pipeline([C.Source(r) for r in x], ranges="frozen", ties="canonical"), 3)
    f = frames(spark, x)
    stream = api.rank_pipeline(f, literal=True, step=1, growth=0).open()
    assert [tuple(r) for r in stream.answers(3).orderBy("rank_out").collect()] == [(1, 1, 17), (2, 2, 14), (3, 0, 13)]
    assert stream.resolved


@pytest.mark.parametrize("ties", ["canonical", "any"])
@pytest.mark.parametrize("strict", [True, False])
def test_frozen_cursors_resolve_at_the_end_of_their_lists(ties, strict):
    raised = 0
    for seed in range(30):
        rng = random.Random(seed)
        x = [r[: rng.randint(8, 12)] for r in rows(rng.randint(3, 6), 12, seed, 15)]
        total = {k: sum(dict(r).get(k, 0) for r in x) for k in {k for r in x for k, _ in r}}
        how = {"p": rng.choice([1, 2, "by_stage"]), "ranges": "frozen", "ties": ties}
        try:
            C.stop_after(C.pipeline([C.Source(r) for r in x], **how), 20)
        except C.UnresolvedRange:
            raised += 1
        j = C.pipeline([C.Source(r) for r in x], unresolved="resolve", **how)
        if not strict:
            j = scanning(j)
        got = C.stop_after(j, 20)
        assert len(got) == len(total) and {i.key for i in got} == set(total)
        assert all(i.worst <= total[i.key] <= i.best for i in got)
        assert all(total[a.key] >= total[b.key] for a, b in zip(got, got[1:], strict=False))
    assert raised > 3


@pytest.mark.parametrize("seed", [7])
def test_baselines_have_the_depths_of_the_cursor(spark, seed):
    x, k = rows(3, 80, seed, 20), 6
    f = frames(spark, x)
    fresh = lambda: [C.Source(r) for r in x]
    truth = [tuple(r) for r in bulk.naive(f, k).collect()]
    mw = C.MultiWay(fresh())
    top = mw.top(k)
    rows_ = baselines.nra_topk(f, k).orderBy("rank_out").collect()
    assert [(r["key"], r["worst"], r["best"]) for r in rows_] == [(i.key, i.worst, i.best) for i in top]
    assert {r["depth"] for r in rows_} == {max(mw.accesses())}
    sc = C.MultiWay(fresh(), need="complete")
    sc.top(k)
    assert {r["depth"] for r in baselines.stream_combine_topk(f, k).collect()} == {max(sc.accesses())}
    for policy in ("round_robin", "fixed", "steepest"):
        cost = baselines.Cost()
        assert [tuple(r) for r in baselines.ta_topk(f, k, policy=policy, cost=cost).collect()] == truth
        _, depths, random_reads = C.threshold_algorithm(fresh(), k, step=policy)
        assert (cost.depths, cost.random) == (depths, random_reads), policy
    cost = baselines.Cost()
    assert [tuple(r) for r in baselines.fa_topk(f, k, cost=cost).collect()] == truth
    _, depths, random_reads = C.first_algorithm(fresh(), k)
    assert (cost.depths, cost.random) == (depths, random_reads)
    for h in (3, 10):
        cost = baselines.Cost()
        assert [tuple(r) for r in baselines.ca_topk(f, k, h=h, cost=cost).collect()] == truth
        _, depths, random_reads = C.combined_algorithm(fresh(), k, h=h)
        assert (cost.depths, cost.random) == (depths, random_reads), h


def scanning(j):
    """The same operator with its buffer scanned."""
    for x in (j, j.left):
        if isinstance(x, C.RangeRankJoin):
            x._kept = False
    return j


@pytest.mark.parametrize("ties", ["any", "canonical"])
@pytest.mark.parametrize("report", ["any", "complete"])
def test_heaps_equal_scans(ties, report):
    for seed in range(12):
        x = rows(3, 50, seed, random.Random(seed).choice([2, 20, 60]))
        how = {"ties": ties, "report": report, "ranges": "frozen", "p": [1, 2]}
        a, b = C.pipeline([C.Source(r) for r in x], **how), scanning(C.pipeline([C.Source(r) for r in x], **how))
        for _ in range(30):
            try:
                want = b.next()
            except C.UnresolvedRange:
                with pytest.raises(C.UnresolvedRange):
                    a.next()
                break
            assert a.next() == want
            assert a.edges() == b.edges() and a.buffers() == b.buffers()


def test_passing_over_read_tuples_changes_no_count():
    for seed in range(8):
        x = rows(2, 40, seed, 40)
        same = lambda keys: len({k for k in keys if k is not None}) == 1
        a, b = (C.BestFirst([C.Source(r) for r in x], on) for on in (None, same))
        got, want = C.stop_after(a, 15), C.stop_after(b, 15)
        assert [i.worst for i in got] == [i.worst for i in want]  # ties may come in another order
        assert a.accesses() == b.accesses() and a.expanded <= b.expanded


def test_only_the_asked_for_search_passes_over_tuples():
    held = []
    for seed in range(8):
        x = rows(2, 40, seed, 40)
        a, b = (C.BestFirst([C.Source(r) for r in x], pass_over=over) for over in (True, False))
        assert [i.worst for i in C.stop_after(a, 15)] == [i.worst for i in C.stop_after(b, 15)] and a.accesses() == b.accesses()
        assert a.expanded <= b.expanded and a.max_buffer <= b.max_buffer
        held.append((a.expanded, b.expanded))
    assert any(a < b for a, b in held)


@pytest.mark.parametrize("next_var", ["given", "read", "deepest"])
def test_choice_of_variable_keeps_the_answers(next_var):
    x = rows(4, 30, 9, 30)
    total = {i: sum(dict(r)[i] for r in x) for i in range(30)}
    got = C.stop_after(C.BestFirst([C.Source(r) for r in x], next_var=next_var), 10)
    assert [i.worst for i in got] == sorted(total.values(), reverse=True)[:10]
    other = C.stop_after(C.BestFirst([C.Source(r) for r in x[:2]], lambda k: None in k or (k[0] + k[1]) % 3 == 0, next_var=next_var), 10)
    want = sorted((dict(x[0])[a] + dict(x[1])[b] for a in range(30) for b in range(30) if (a + b) % 3 == 0), reverse=True)[:10]
    assert [i.worst for i in other] == want


def test_orders_and_empty_schedule(spark):
    f = frames(spark, rows(4, 50, 3))
    assert sorted(rules.order_inputs(f, "exhaustive")) == [0, 1, 2, 3] and rules.order_inputs(f, "given") == [0, 1, 2, 3]
    assert incremental.Listed(f[0]).size == 50
    with pytest.raises(KeyError):
        bulk.resolve("no such function")
