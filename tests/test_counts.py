"""The counting tier at size: one run for all k, lists in columns, no scan of the buffer for each read."""

import random

import numpy as np
import pytest

from rankfuse.operators import cursor as C
from rankfuse.operators import traced
from rankfuse.queries import rank as R


def tied(m, n, seed, high):
    rng = random.Random(seed)
    return [[(k, rng.randint(0, high)) for k in range(n) if rng.random() < 0.9] for _ in range(m)]


def columns(rows):
    return C.Columns(np.array([k for k, _ in rows], np.int64), np.array([g for _, g in rows], np.int64))


@pytest.mark.parametrize("op", ["range", "best_first_pipeline", "multiway", "complete"])
def test_one_run_has_the_counts_of_a_run_per_k(op):
    how = R._FROZEN if op == "range" else {}
    for seed in range(12):
        x = tied(3, 40, seed, [3, 30, 1000][seed % 3])
        got = traced.measures(op, [2, 5, 10, 100], 2, **how)([C.Source(columns(r)) for r in x])
        assert got == [traced.measure(op, k, 2, **how)([C.Source(r) for r in x])[0] for k in (2, 5, 10, 100)]


def test_a_study_runs_a_pipelined_operator_once():
    assert len(R._by_run(R._E3)) == 4 and sum(len(r[3]) for r in R._by_run(R._E3)) == len(R._E3) == 28


def test_runs_get_their_lists_in_order(spark):
    x = tied(3, 300, 5, 50)
    f = [spark.createDataFrame(r, "key bigint, grade bigint").repartition(3) for r in x]
    runs = [((0, 2), lambda s: [(len(s), s[0].next().key, len(s[1].rows))]), ((1,), lambda s: [(len(s), s[0].next().key, len(s[0].rows))])]
    first = [min(r, key=lambda t: (-t[1], t[0]))[0] for r in x]
    got = traced.over_runs(f, runs, "n int, key bigint, rows int").collect()
    assert sorted(tuple(r) for r in got) == [(1, first[1], len(x[1])), (2, first[0], len(x[2]))]
