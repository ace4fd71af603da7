"""Counts over packed lists are those of the row-at-a-time operators, at a size and with ties that these don't get through."""

import random
import time

import numpy as np
import pytest

from rankfuse.operators import counted, traced
from rankfuse.operators import cursor as C
from rankfuse.queries import rank as R


def columns(rows):
    return C.Columns(np.array([k for k, _ in rows], np.int64), np.array([g for _, g in rows], np.int64))


def copied(m, size, copies, seed, high):
    """Lists of tied copies, each lacking some objects; half of them follow a common order."""
    rng = random.Random(seed)
    base = [rng.randint(0, high) for _ in range(size)]
    x = [[(k, base[k] + rng.randint(0, high // 4 + 1) if seed % 2 else rng.randint(0, high)) for k in range(size)] for _ in range(m)]
    return [[(k + 1000 * j, g) for j in range(copies) for k, g in r if rng.random() > 0.1 * (seed % 3)] for r in x]


CASES = [("range", 1), ("range", 2), ("range", "by_stage"), ("best_first_pipeline", 1), ("multiway", 1)]


@pytest.mark.parametrize("op,p", CASES)
def test_one_pass_has_the_counts_of_every_run_of_the_cursor(op, p, monkeypatch):
    how = traced.COUNTED[op]
    wanted = [(5, [3, 20]), (2, [3, 20]), (4, [1, 7, 300])]
    for seed in range(24):
        x = copied(5, [1, 12, 25][seed % 3], [1, 4][seed // 3 % 2], seed, [0, 3, 40, 1000][seed % 4])
        if not any(x):
            continue
        want = [row for m, ks in wanted for row in traced.measures(op, ks, p, **how)([C.Source(r) for r in x[:m]])]
        with monkeypatch.context() as patch:
            patch.setattr(C, "pipeline", None)  # no operator of the cursor is run
            patch.setattr(C, "best_first_pipeline", None)
            patch.setattr(C, "MultiWay", None)
            assert traced.shared(op, wanted, p, **how)([C.Source(columns(r)) for r in x]) == want


def test_lists_without_rows_and_repeated_keys():
    x = [[], [(1, 5), (2, 4)], []]
    for op, p in CASES:
        how = traced.COUNTED[op]
        for lists in (x, x[1:], [x[1], x[1], x[0]]):
            want = traced.measures(op, [1, 9], p, **how)([C.Source(r) for r in lists])
            assert traced.measures(op, [1, 9], p, **how)([C.Source(columns(r)) for r in lists]) == want
    with pytest.raises(ValueError):
        traced.measures("range", [9], **R._FROZEN)([C.Source(columns([(1, 5), (1, 4)])), C.Source(columns([(1, 5)]))])


def test_tied_states_of_the_search_move_at_once():
    n = 4000
    began = time.process_time()
    row = traced.measures("best_first_pipeline", [n])([C.Source(columns([(k, 10) for k in range(n)])), C.Source(columns([(k, k) for k in range(n)]))])[0]
    assert row[8] == [n, n] and row[7] == n + 1 and time.process_time() - began < 15


def test_a_study_passes_over_each_sequence_of_lists_once():
    e4 = [(f"p={p}", "range", tuple(range(m)), 20, p, R._FROZEN) for m in range(2, 7) for p in (1, 2, "by_stage")]
    runs = R._by_lists(R._by_run(e4))
    assert sorted(r[0] for r in runs) == ["p=1", "p=2", "p=by_stage"] and all(sorted(m for m, _ in r[3]) == [2, 3, 4, 5, 6] for r in runs)
    assert len(R._by_lists(R._by_run(R._e2(6)))) == len(R._by_lists(R._by_run(R._E1))) == 3
    orders = [("range", "range", o, 20, 2, R._FROZEN) for o in ((0, 1, 2), (1, 0, 2))]
    assert len(R._by_lists(R._by_run(orders))) == 2  # other lists first, so another sequence


def test_runs_are_in_tasks_of_their_own(spark):
    from pyspark.sql import functions as F

    lists = [spark.createDataFrame([(k, k % 7) for k in range(50)], "key bigint, grade bigint")]
    got = traced.over_runs(lists, [((0,), lambda s, n=n: [(n,)]) for n in range(6)], "n int").select("n", F.spark_partition_id().alias("task")).collect()
    assert sorted(r["n"] for r in got) == list(range(6)) and len({r["task"] for r in got}) == 6


@pytest.mark.parametrize("horizon", [3, 1024])
def test_ranged_stages_have_the_answers_and_counts_of_each_step(horizon, monkeypatch):
    monkeypatch.setattr(counted, "HORIZON", horizon)
    for seed in range(20):
        x = counted.Numbered([columns(r).columns() for r in copied(4, [1, 12, 25, 60][seed % 4], [1, 4][seed // 3 % 2], seed, [0, 3, 40, 1000, 100000][seed % 5])])
        for factors in ([1, 1, 1], [1, 2, 3], [3, 1, 2]):
            below, high = None, sum(int(g[0]) for g in x.grades if len(g))
            for j, stage in enumerate(counted._stages("range", x, factors), 1):
                plain = counted.Stage(below)
                exact = lambda j=j: sum(x.by_id(i) for i in range(j + 1))
                plain.answers = counted._ranged(plain, below.handed() if below else x.rows(0), x.ids[j], x.by_id(j), factors[j - 1], x.n, high, exact)
                plain.ahead(x.n + 1)
                stage.ahead(x.n + 1)
                assert plain.first == list(zip(stage.ids.tolist(), stage.low.tolist(), stage.top.tolist()))
                assert all(plain.counts(k) == stage.counts(k) for k in range(len(plain.first) + 2))
                below = plain


def test_ranged_stages_over_long_lists_take_no_row_at_a_time(monkeypatch):
    rng, n = np.random.default_rng(5), 60_000
    keys = np.arange(n, dtype=np.int64)
    x = [C.Columns(keys, np.repeat(rng.integers(1, 1000, n // 60), 60)) for _ in range(4)]
    monkeypatch.setattr(counted, "_ranged", None)
    row = traced.shared("range", [(4, [20])], 1, **R._FROZEN)([C.Source(c) for c in x])[0]
    assert row[8][0] > n // 4


def test_lists_of_a_study_are_built_together(spark, sf_dir):
    from rankfuse.sources import catalog as G

    for family, m in (("part", 6), ("customer", 6), ("user", 5), ("feature", 6)):
        norm = family != "feature"
        run = ((0,), lambda s: [(-1, 0, 0)])
        runs = [((i,), lambda s, i=i: [(i, k, g) for k, g in s[0].rows]) for i in range(m)]
        got = traced.over_runs(R.together(spark, sf_dir, family, m), [*runs, run], "input int, key bigint, grade bigint", norm=norm).where("input >= 0").collect()
        want = [(i, r["key"], r["grade"]) for i, x in enumerate(R.lists(spark, sf_dir, family, m)) for r in x.collect()]
        assert sorted(map(tuple, got)) == sorted(want)
    assert len(G.together(spark, sf_dir, "part", 5).inputFiles()) == 2
    plan = G.together(spark, sf_dir, "part", 5)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("FileScan") == 2  # lineitem and part


def test_grades_of_a_whole_list_are_normalised_in_integers():
    big = np.array([3 * 10**17, 10**17 + 1, 0, -(10**17) - 1], np.int64)
    assert traced.normalised(big).tolist() == [1_000_000, 333_333, 0, -333_333]
    assert traced.normalised(np.zeros(2, np.int64)).tolist() == [0, 0] and len(traced.normalised(np.zeros(0, np.int64))) == 0
