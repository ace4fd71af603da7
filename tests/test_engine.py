"""The bulk tier, plans, sources, streams and the registered queries."""

import random

import pytest
from comparing import rows_equal
from pyspark.sql import functions as F

from rankfuse import api
from rankfuse.experiments.studies import check_exact
from rankfuse.functions.combine import weighted
from rankfuse.operators import bulk, relational
from rankfuse.operators.bestfirst import best_first_join, plain_join_topk
from rankfuse.plans import rules
from rankfuse.queries import rank, streams, surface
from rankfuse.sources import nn, ranked
from rankfuse.streaming import ranked as stream


def lists(spark, m=3, n=400, seed=1, ties=50, hole=0.1):
    rng = random.Random(seed)
    out = []
    for _ in range(m):
        rows = [(i, rng.randint(0, ties) * 10) for i in range(n) if rng.random() > hole]
        out.append(spark.createDataFrame(rows, "key bigint, grade bigint"))
    return out


@pytest.mark.parametrize("combine", ["sum", "min", "max", "product", "avg"])
@pytest.mark.parametrize("match", ["outer", "inner"])
def test_rounds_equal_one_pass(spark, combine, match):
    x = lists(spark, hole=0.2)
    for k in (1, 10):
        assert check_exact(bulk.multiway(x, k, combine, match, first_share=0.05), bulk.naive(x, k, combine, match))


def test_depths_and_shapes_do_not_change_answers(spark):
    x = lists(spark, 4, seed=2)
    want = bulk.naive(x, 12)
    frames = [api.rank_pipeline(x, p=p, strategy="rounds") for p in (1, 3, "by_stage", "auto")]
    frames += [api.range_rank_join(api.range_rank_join(x[0], x[1]), api.range_rank_join(x[2], x[3])), api.range_rank_join_n(x), api.rank_pipeline(x, order="best_estimate")]
    for f in frames:
        assert check_exact(f.stop_after(12), want)


def test_weighted_pipeline_and_mixed_functions(spark):
    x = lists(spark, 3, seed=3)
    assert check_exact(api.rank_pipeline(x, weighted([3, 2, 1])).stop_after(9), bulk.naive(x, 9, weighted([3, 2, 1])))
    mixed = api.range_rank_join(api.range_rank_join(x[0], x[1], "max"), x[2], "sum").stop_after(9)
    state = bulk.grades_by_key(x).select("key", (F.greatest(F.coalesce("g0", F.lit(0)), F.coalesce("g1", F.lit(0))) + F.coalesce("g2", F.lit(0))).alias("score"))
    assert check_exact(mixed, bulk.finish(state, 9))


def test_batches_filters_and_views(spark):
    x = lists(spark, 3, seed=4)
    frame = api.rank_pipeline(x)
    parts = [frame.next_batch(5).collect() for _ in range(4)]
    assert [tuple(r) for p in parts for r in sorted(p)] == [tuple(r) for r in bulk.naive(x, 20).collect()]
    odd = frame.filter("key % 2 = 1").stop_after(7)
    assert check_exact(odd, bulk.naive([i.where("key % 2 = 1") for i in x], 7))
    some = spark.range(0, 100).select(F.col("id").alias("anything"))
    assert check_exact(frame.keep(some).stop_after(7), bulk.naive([i.where("key < 100") for i in x], 7))
    api.range_rank_join(x[0], x[1]).as_view("two", k=3)
    assert spark.table("two").count() == 3
    assert check_exact(api.range_rank_join(api.RankedFrame.from_view("two"), x[2]).stop_after(7), bulk.naive(x, 7))
    assert "RankJoin sum" in frame.explain(5) and "Chosen" in frame.explain(5)


def test_empty_and_small_inputs(spark):
    none = spark.createDataFrame([], "key bigint, grade bigint")
    one = spark.createDataFrame([(7, 3)], "key bigint, grade bigint")
    assert bulk.multiway([none, none], 5).collect() == []
    assert [tuple(r) for r in bulk.multiway([none, one], 5).collect()] == [(1, 7, 3)]
    assert bulk.multiway([none, one], 5, match="inner").collect() == []
    for wrong in ([(None, 1)], [(1, None)], [(1, -4)]):
        with pytest.raises(ValueError):
            ranked.validate(spark.createDataFrame(wrong, "key bigint, grade bigint"))
    twice = spark.createDataFrame([(1, 1), (1, 2)], "key bigint, grade bigint")
    with pytest.raises(ValueError):
        ranked.validate(twice)
    ranked.validate(twice, unique=False)


def test_rounds_stop_early_on_correlated_lists(spark):
    n = 20000
    x = [spark.range(n).select(F.col("id").alias("key"), (F.lit(n) - F.col("id") + F.pmod(F.xxhash64("id", F.lit(i)), F.lit(50))).alias("grade")) for i in range(3)]
    report = bulk.Report()
    got = bulk.multiway(x, 10, report=report)
    assert check_exact(got, bulk.naive(x, 10))
    assert max(report.shares[-1]) < 0.05 and report.rounds <= 3
    plan = bulk.bounds(x, [19000.0] * 3)._jdf.queryExecution().toString()
    assert "SinglePartition" not in plan


def test_cut_off_reaches_the_scan(spark, tmp_path):
    x = lists(spark, 1, 2000, seed=5, ties=1000)[0]
    path = str(tmp_path / "store")
    ranked.write_banded(x, path, 8)
    part = ranked.read_banded(spark, path, 9000)
    assert part.count() == x.where("grade >= 9000").count()
    assert "GreaterThanOrEqual(grade,9000)" in part._jdf.queryExecution().toString()
    assert ranked.read_banded(spark, path, bands=[0]).agg(F.min("grade")).first()[0] > ranked.read_banded(spark, path, bands=[7]).agg(F.max("grade")).first()[0]


def test_ranges_enclose(spark):
    x = lists(spark, 3, seed=6)
    truth = dict(bulk.grades_by_key(x).select("key", bulk.worst(bulk.resolve("sum"), 3)).collect())
    rows = bulk.ranged(x, 15).collect()
    assert len(rows) == 15 and all(r["worst"] <= truth[r["key"]] <= r["best"] for r in rows)


def test_global_rank(spark):
    x = lists(spark, 1, 1000, seed=7)[0]
    got = [(r["key"], r["rank"]) for r in ranked.with_rank(x).orderBy("rank").collect()]
    want = sorted(x.collect(), key=lambda r: (-r["grade"], r["key"]))
    assert got == [(r["key"], i) for i, r in enumerate(want, 1)]


def test_best_first_bulk_equals_plain_join(spark):
    rng = random.Random(8)
    a = spark.createDataFrame([(i, rng.randint(0, 9), rng.randint(0, 500)) for i in range(300)], "ka bigint, ja bigint, ga bigint")
    b = spark.createDataFrame([(i, rng.randint(0, 9), rng.randint(0, 500)) for i in range(300)], "kb bigint, jb bigint, gb bigint")
    for on in (F.col("ja") == F.col("jb"), F.abs(F.col("ga") - F.col("gb")) <= 3, F.col("ja") * 2 < F.col("jb")):
        report: dict = {}
        got = best_first_join([a, b], ["ga", "gb"], [["ka"], ["kb"]], on, 11, report=report)
        assert got.collect() == plain_join_topk([a, b], ["ga", "gb"], [["ka"], ["kb"]], on, 11).collect()
        assert report["cells"] <= report["listed"]
    never = best_first_join([a, b], ["ga", "gb"], [["ka"], ["kb"]], F.col("ja") == F.col("jb") + 100, 5)
    assert never.collect() == []


def test_order_and_factors(spark):
    n = 500
    base = spark.range(n).select(F.col("id").alias("key"), F.col("id").alias("grade"))
    noise = spark.range(n).select(F.col("id").alias("key"), F.pmod(F.xxhash64("id"), F.lit(500)).alias("grade"))
    near = spark.range(n).select(F.col("id").alias("key"), (F.col("id") * 2).alias("grade"))
    assert rules.order_inputs([noise, base, near])[:2] == [1, 2]
    assert rules.factors(3, "by_stage") == [1, 2, 3] and rules.factors(3, "auto", 100) == [1, 2, 2]
    assert rules.choose([noise, base], 5, bulk.resolve("sum"), key_join=False)[0] == "best_first"


def test_joins(spark):
    a = spark.createDataFrame([(1, 1, 5), (2, 1, 20), (3, 2, 1)], "id bigint, by bigint, ts bigint")
    b = spark.createDataFrame([(10, 1, 4), (11, 1, 5), (12, 1, 25)], "id bigint, by bigint, ts bigint")
    assert sorted(map(tuple, relational.asof_join(a, b, "by", "ts", "id", "id").collect())) == [(1, 11), (2, 11), (3, None)]
    p = spark.createDataFrame([(1,), (15,), (40,)], "v int")
    r = spark.createDataFrame([(0, 15, "x"), (15, 39, "y")], "lo int, hi int, n string")
    assert sorted((t["v"], t["n"]) for t in relational.range_join(p, "v", r, "lo", "hi", 10).collect()) == [(1, "x"), (15, "x"), (15, "y")]


def test_nearest(spark, sf_dir):
    e = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    q = list(e.where("vec_id = 3").first()["embedding"])
    exact = nn.nearest_pruned(e, "vec_id", "embedding", q, 0, 64, 10).collect()
    loose = nn.approximate(e, "vec_id", "embedding", q, 10, bits=3, tables=16).collect()
    assert exact[0]["key"] == 3
    assert len({r["key"] for r in exact} & {r["key"] for r in loose}) >= 5


def test_all_neighbours_equal_the_batch_of_all(spark):
    rng = random.Random(9)
    rows = [(i, [rng.random() for _ in range(8)]) for i in range(150)]
    rows += [(i + 200, v) for i, v in rows[:30]]
    e = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>")
    slices = [(0, 4), (4, 7)]
    want = nn.query_batch(e, "vec_id", "embedding", [i for i, _ in rows], slices, 7)
    for block in (40, 4096):
        got = nn.all_neighbours(e, "vec_id", "embedding", slices, 7, block)
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


@pytest.mark.parametrize("p", [1, 2])
def test_trace_reports_below_the_grid(spark, monkeypatch, p):
    n, rng = 8000, random.Random(10)
    grades = [rng.sample(range(1, 10**6), n) for _ in range(2)]
    x = [spark.createDataFrame(list(enumerate(g)), "key bigint, grade bigint") for g in grades]
    monkeypatch.setattr(rank, "lists", lambda *_: x)
    got = {r["left_depth"]: r["reported"] for r in rank._trace_binary(p)[0](spark, "").collect()}
    order = [sorted(range(n), key=lambda key, g=g: -g[key]) for g in grades]
    firsts: dict = {}
    for d in range(1, n // p):
        met = [set(order[0][:d]), set(order[1][: d * p])]
        low = [grades[0][order[0][d - 1]], grades[1][order[1][d * p - 1]]]
        state = sorted(((-sum(g[key] for g, m in zip(grades, met, strict=True) if key in m), -sum(g[key] if key in m else v for g, m, v in zip(grades, met, low, strict=True)), key) for key in met[0] | met[1]))
        later = [sum(low)] * (len(state) + 1)
        for j in range(len(state) - 1, -1, -1):
            later[j] = max(later[j + 1], -state[j][1])
        for j, (w, _, key) in enumerate(state):
            if -w < later[j + 1]:
                break
            firsts.setdefault(key, d)
        if len(firsts) >= rank.K:
            break
    want: dict = {}
    for d in sorted(firsts.values())[: rank.K]:
        want[d] = want.get(d, 0) + 1
    assert max(want) > 256 and got == want


def test_buffer_is_walked_to_the_end(spark, sf_dir):
    got = rank.QUERIES["trace_nra_buffer_by_depth"](spark, sf_dir)
    n = spark.read.parquet(f"{sf_dir}/part.parquet").count()
    assert n > 64 and tuple(got.orderBy(F.desc("depth")).first()) == (n, n)


def test_user_days_take_all_events_and_miss_keys(spark, sf_dir):
    x = rank._user_days(spark, sf_dir)
    days = [r[0] for r in x[1].select(F.col("key") % 100000).distinct().collect()]
    keys = [{r["key"] for r in i.collect()} for i in x]
    assert len(days) > 1 and keys[0] - keys[1] and keys[1] - keys[0]
    assert sum(i.agg(F.sum("grade")).first()[0] for i in x) == spark.read.parquet(f"{sf_dir}/events.parquet").where("event_type in ('purchase', 'view', 'click')").agg(F.sum(F.round(F.abs("value") * 100).cast("bigint"))).first()[0]


def test_stream_of_bands_reports_in_order(spark, sf_dir):
    path = streams._band_files(spark, sf_dir)
    s = spark.readStream.schema("query bigint, input bigint, key bigint, grade bigint").option("maxFilesPerTrigger", 1).parquet(path)
    got = stream.run_to_table(stream.rank_stream(s, 3), "test").orderBy("batch", F.col("worst").desc()).limit(5).collect()
    want = bulk.naive(rank.lists(spark, sf_dir, "part", 3), 5).collect()
    assert {r["key"] for r in got} == {r["key"] for r in want}


def test_late_rows_are_dropped(spark, tmp_path):
    import datetime as dt
    import os
    import time

    schema = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
    path = str(tmp_path / "events.parquet")
    parts = [[dt.datetime(2024, 1, 1 + d, h) for h in range(24)] for d in (0, 1, 2)] + [[dt.datetime(2023, 12, 1)]]  # the last file is late
    known: set = set()
    for n, times in enumerate(parts):
        spark.createDataFrame([(i, t, 1, "view", 1.0, "{}") for i, t in enumerate(times)], schema).coalesce(1).write.mode("append").parquet(path)
        new = {f for f in os.listdir(path) if f.endswith(".parquet")} - known
        for f in new:
            os.utime(os.path.join(path, f), (time.time() - 100 + 10 * n,) * 2)
        known |= new
    out = stream.run_to_table(stream.tumbling(stream.events_stream(spark, str(tmp_path))), "late").collect()
    assert out and all(r["start"].year == 2024 for r in out)


FAST = [n for n in {**rank.SQL, **surface.SQL} if not n.startswith(("emb_q_m4", "emb_q_m5", "emb_q_m6"))]


@pytest.mark.parametrize("name", FAST)
def test_query_equals_sql(spark, sf_dir, duck, name):
    query = {**rank.QUERIES, **surface.QUERIES}[name]
    rows_equal(query(spark, sf_dir), duck, {**rank.SQL, **surface.SQL}[name])


@pytest.mark.parametrize("name", list(streams.SQL))
def test_stream_equals_sql(spark, sf_dir, duck, name):
    rows_equal(streams.QUERIES[name](spark, sf_dir), duck, streams.SQL[name])


def test_entry_without_the_text_operators(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 20
    assert set(e.oracle_sql()) <= set(e.queries())
