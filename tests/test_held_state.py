"""Joins with steady steps keep few objects as rows: no table and no round of jobs for each step, same objects and counts."""

import random

import pytest

from rankfuse import api
from rankfuse.operators import baselines, incremental
from rankfuse.operators import cursor as C


def frames(spark, m, n, seed, high):
    rng = random.Random(seed)
    lists = [[(k, 3 * (n - k) + rng.randint(0, high)) for k in range(n) if rng.random() < 0.9] for _ in range(m)]
    return lists, baselines.ranked([spark.createDataFrame(r, "key bigint, grade bigint").coalesce(1) for r in lists])


def walked(stream, n):
    return [tuple(r) for r in stream.take(n).orderBy("pos").collect()], stream.edges(), stream.accesses(), stream.rounds, stream.resolved, stream.exhausted


@pytest.mark.parametrize("m,how,n,most", [(2, {"report": "complete", "p": 2}, 5, 0), (3, {"ties": "any", "p": [1, 3]}, 40, 15)])
def test_rows_held_equal_tables(spark, monkeypatch, m, how, n, most):
    _, f = frames(spark, m, 20, n, 25)
    open_ = lambda: api.rank_pipeline(f, literal=True, step=8, growth=0, **how).open()
    got = walked(open_(), n)
    monkeypatch.setattr(incremental, "HELD", most)  # tables from the first step, or from a later one
    assert walked(open_(), n) == got


def test_steps_write_no_tables_and_fetch_rows_together(spark, monkeypatch):
    lists, f = frames(spark, 3, 300, 4, 120)
    stream = api.rank_pipeline(f, p=[1, 2], literal=True, ties="any", step=1, growth=0).open()
    fetched = []
    between = incremental.Listed._between
    monkeypatch.setattr(incremental, "written", None)
    monkeypatch.setattr(incremental.Listed, "_between", lambda self, low, high: fetched.append(low) or between(self, low, high))
    got = [tuple(r)[1:] for r in stream.take(10).orderBy("pos").collect()]
    want = C.pipeline([C.Source(r) for r in lists], p=[1, 2], ranges="frozen", ties="any")
    assert got == [(i.key, i.worst, i.best) for i in C.stop_after(want, 10)]
    assert stream.edges() == want.edges() and stream.accesses() == want.accesses()
    assert len(fetched) == 3 and stream.rounds > 10
