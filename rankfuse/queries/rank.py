"""Queries of the ranked-join methods, their baselines, counts and experiments."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import api
from ..functions.combine import weighted
from ..operators import baselines, bulk, traced
from ..operators import cursor as C
from ..operators.bestfirst import best_first_join

from ..sources import catalog as G
from ..sources.ranked import normalise, with_rank, written

K = 20
Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
_kept: dict[tuple, DataFrame] = {}


def stored(spark: SparkSession, sf_dir: str, family: str, i: int, norm: bool = True, where: str = "") -> DataFrame:
    """A list as a table in the shared folder, written once per application."""
    key = (spark.sparkContext.applicationId, sf_dir, family, i, norm, where)
    if key not in _kept:
        if family == "feature":
            df = G.feature(spark, sf_dir, i, G.query_vector(spark, sf_dir))
        else:  # written first, so that the largest grade and the order don't aggregate the table again
            df = written(G.ranked(spark, sf_dir, family, i, False, where), f"{family}-{i}-raw")
            df = normalise(df) if norm else df
        _kept[key] = written(df.repartitionByRange(8, F.col("grade").desc()).sortWithinPartitions(F.col("grade").desc(), "key"), f"{family}-{i}")
    return _kept[key]


def together(spark: SparkSession, sf_dir: str, family: str, m: int) -> DataFrame:
    """The first m lists of a family, not normalised and in no order, as one table (key, grade, input), written once per application."""
    key = (spark.sparkContext.applicationId, sf_dir, family, m, "together")
    if key not in _kept:
        _kept[key] = written(G.together(spark, sf_dir, family, m), f"{family}-{m}-together")
    return _kept[key]


def lists(spark, sf_dir, family, which, norm=True, where="") -> list[DataFrame]:
    return [stored(spark, sf_dir, family, i, norm, where) for i in ([*range(1, which + 1)] if isinstance(which, int) else which)]


def indexed(spark: SparkSession, sf_dir: str, family: str, which, norm: bool = True) -> list[DataFrame]:
    """Lists with their ranks (key, grade, rank), in order of rank: what sorted access needs; written once per application."""
    out = []
    for i in [*range(1, which + 1)] if isinstance(which, int) else which:
        key = (spark.sparkContext.applicationId, sf_dir, family, i, norm, "ranked")
        if key not in _kept:
            _kept[key] = written(with_rank(stored(spark, sf_dir, family, i, norm)).sortWithinPartitions("rank"), f"{family}-{i}-ranked")
        out.append(_kept[key])
    return out


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = " ".join(sql.split()) if "\n" in sql else sql


def topk(name: str, family: str, which, run: Callable[[list[DataFrame]], DataFrame], k: int = K, norm: bool = True, where: str = "", source: Callable = None, **sql) -> None:
    add(name, lambda s, d: run(source(s, d, family, which, norm) if source else lists(s, d, family, which, norm, where)), G.family_sql(family, which, k, norm=norm, where=where, **sql))


# range-graded rank join ---------------------------------------------------
topk("rgj_binary_part", "part", 2, lambda x: api.range_rank_join(*x, p=2).stop_after(K))
for _m in (3, 4, 6):
    topk(f"rgj_pipeline_m{_m}_part", "part", _m, lambda x: api.rank_pipeline(x, p=2).stop_after(K))
topk("rgj_bushy_m4_part", "part", 4, lambda x: api.range_rank_join(api.range_rank_join(x[0], x[1]), api.range_rank_join(x[2], x[3])).stop_after(K))
topk("rgj_nary_m3_part", "part", 3, lambda x: api.range_rank_join_n(x).stop_after(K))
topk("rgj_weighted_part", "part", 3, lambda x: api.rank_pipeline(x, weighted([3, 2, 1])).stop_after(K), combine="weighted", weights=[3, 2, 1])
for _c in ("min", "max", "product"):
    topk(f"rgj_{_c}_part", "part", 2 if _c == "product" else 3, lambda x, c=_c: api.rank_pipeline(x, c).stop_after(K), combine=_c)
topk("rgj_average_part", "part", 3, lambda x: api.range_rank_join_n(x, "avg").stop_after(K), combine="avg")
for _p in (1, 2, 3, 4):
    topk(f"rgj_p{_p}_part", "part", 3, lambda x, p=_p: api.rank_pipeline(x, p=p, strategy="rounds").stop_after(K))
topk("rgj_p_by_stage_part", "part", 4, lambda x: api.rank_pipeline(x, p="by_stage", strategy="rounds").stop_after(K))
topk("rgj_p_auto_part", "part", 4, lambda x: api.rank_pipeline(x, p="auto", strategy="rounds").stop_after(K))
topk("rgj_ordered_inputs_part", "part", 4, lambda x: api.rank_pipeline(x, p=2, order="best_estimate").stop_after(K))
topk("rgj_customer_m4", "customer", 4, lambda x: api.rank_pipeline(x, p="by_stage").stop_after(K))
topk("rgj_customer_m6", "customer", 6, lambda x: api.rank_pipeline(x, p="by_stage").stop_after(K))
topk("rgj_supplier_m3", "supplier", 3, lambda x: api.rank_pipeline(x, p=2).stop_after(K))
topk("rgj_user_event_types", "user", 5, lambda x: api.rank_pipeline(x, p=2).stop_after(K))
topk("rgj_pages_m3", "page", 3, lambda x: api.rank_pipeline(x, p=2).stop_after(K))
topk("rgj_conversations_m3", "conversation", 3, lambda x: api.rank_pipeline(x, p=2).stop_after(K))
topk("rgj_doc_keywords_m3", "keyword", 3, lambda x: api.rank_pipeline(x, match="inner").stop_after(K), norm=False, match="inner")
topk("rgj_outer_missing_doc", "keyword", 3, lambda x: api.rank_pipeline(x).stop_after(K), norm=False)
def _user_days(spark: SparkSession, sf_dir: str) -> list[DataFrame]:
    """Grades of each user and day (days since 1970 below 100,000) over all events."""
    events = G.table(spark, sf_dir, "events")
    key = F.col("user_id") * 100000 + F.unix_date(F.col("ts").cast("date"))
    return [events.where(F.col("event_type") == e).groupBy(key.cast("bigint").alias("key")).agg(F.sum(F.round(F.abs("value") * 100).cast("bigint")).alias("grade")) for e in ("purchase", "view", "click")]


_USER_DAY_SQL = [f"SELECT CAST(user_id * 100000 + (CAST(ts AS DATE) - DATE '1970-01-01') AS BIGINT) AS key, CAST(sum(CAST(round(abs(value) * 100) AS BIGINT)) AS BIGINT) AS grade FROM events WHERE event_type = '{e}' GROUP BY 1" for e in ("purchase", "view", "click")]
add("rgj_inner_missing_user", lambda s, d: api.rank_pipeline(_user_days(s, d), match="inner", strategy="rounds").stop_after(K), G.topk_sql(_USER_DAY_SQL, K, match="inner"))
add("rgj_outer_missing_user", lambda s, d: api.rank_pipeline(_user_days(s, d), strategy="rounds").stop_after(K), G.topk_sql(_USER_DAY_SQL, K))


def _batches(x: list[DataFrame]) -> DataFrame:
    frame = api.rank_pipeline(x, p=2)
    out = frame.next_batch(5)
    for _ in range(3):
        out = out.unionByName(frame.next_batch(5))
    return out


topk("rgj_next_batch_part", "part", 3, _batches, source=indexed)
# the incremental operators of the plan as it is written: a state per join, ranges handed on
for _n, _how in {"frozen": {}, "live": {"ranges": "live"}, "exact": {"ranges": "exact"}, "complete": {"report": "complete"}, "worst_bottoms": {"bottom": "worst"}}.items():
    topk(f"rgj_literal_{_n}_part", "part", 3, lambda x, h=_how: api.rank_pipeline(x, p=2, literal=True, **h).next_batch(K), source=indexed)
topk("rgj_literal_bushy_m4_part", "part", 4, lambda x: api.range_rank_join(api.range_rank_join(x[0], x[1]), api.range_rank_join(x[2], x[3]), literal=True).next_batch(K), source=indexed)
topk("rgj_literal_inner_doc_keywords", "keyword", 3, lambda x: api.rank_pipeline(x, match="inner", literal=True).next_batch(K), norm=False, match="inner", source=indexed)
# so many answers that frozen ranges overlap when the lists end: the rest is resolved by random access
topk("rgj_frozen_exact_fallback", "supplier", 3, lambda x: api.rank_pipeline(x, literal=True, ranges="frozen").next_batch(10**6), k=10**6, source=indexed)


def _edges(s, d):
    """Objects over each edge of the pipeline, lowest join first, and leaf accesses, for p = 1, 2, 3 on top, all in table steps of 8."""
    rows = []
    for p in (1, 2, 3):
        stream = api.rank_pipeline(indexed(s, d, "part", 3), p=[1, p], literal=True, ties="any", step=8, growth=0).open()
        stream.take(K)
        rows.append((p, stream.edges(), sum(stream.accesses()), stream.rounds))
    return s.createDataFrame(rows, "p int, edges array<int>, accesses int, rounds int")


QUERIES["rgj_literal_edges_part"] = _edges  # tests hold it against the row-at-a-time operators
topk("rgj_cursor_live_part", "part", 3, lambda x: _cursor_answers(x, K, ranges="live", p=2))


def _cursor_answers(inputs: list[DataFrame], k: int, p=1, **how) -> DataFrame:
    """Answers of the row-at-a-time pipeline, scores filled in from the lists."""

    def run(sources):
        full = [dict(x.rows) for x in sources]
        items = C.stop_after(C.pipeline(sources, p=p, **how), k)
        return [(j, i.key, sum(f.get(i.key, 0) for f in full)) for j, i in enumerate(items, 1)]

    return traced.over_lists(inputs, run, "rank_out bigint, key bigint, score bigint")


def _enclosed(s, d):
    x = lists(s, d, "part", 3)
    ranges = bulk.ranged(x, K)
    truth = bulk.lookup(x, ranges.select("key"), K).select("key", bulk.worst(bulk.resolve("sum"), 3).alias("score"))
    return ranges.join(truth, "key").select("key", ((F.col("worst") <= F.col("score")) & (F.col("score") <= F.col("best"))).alias("inside"))


QUERIES["rgj_range_enclosure_part"] = _enclosed  # which of several tied objects lead is free, so there is no SQL

_SEL = "p_size <= 10 AND p_type LIKE '%PROMO%'"


def _selected(s, d):
    parts = G.table(s, d, "part").where(_SEL).select("p_partkey")
    x = lists(s, d, "part", 3)
    return api.range_rank_join(api.range_rank_join(x[0], x[1]).keep(parts), x[2], match="inner").filter("key % 2 = 0").stop_after(K)


add("rgj_selection_levels_part", _selected, f"SELECT row_number() OVER (ORDER BY score DESC, key) AS rank_out, key, score FROM ({G.score_sql([G.list_sql('part', i) for i in (1, 2, 3)], match='inner')}) WHERE key % 2 = 0 AND key IN (SELECT p_partkey FROM part WHERE {_SEL}) ORDER BY score DESC, key LIMIT {K}")


def _doc_filter(s, d):
    good = G.table(s, d, "documents").where("lang = 'en'").join(G.table(s, d, "labels").where("toxic = 0"), "doc_id", "left_semi").select("doc_id")
    return api.rank_pipeline(lists(s, d, "keyword", 3, False)).keep(good).stop_after(K)


add("rgj_doc_quality_filter", _doc_filter, f"SELECT row_number() OVER (ORDER BY score DESC, key) AS rank_out, key, score FROM ({G.score_sql([G.list_sql('keyword', i, False) for i in (1, 2, 3)])}) WHERE key IN (SELECT doc_id FROM documents WHERE lang = 'en') AND key IN (SELECT doc_id FROM labels WHERE toxic = 0) ORDER BY score DESC, key LIMIT {K}")


def _view(s, d):
    x = lists(s, d, "part", 3)
    api.range_rank_join(x[0], x[1]).as_view("sold_parts")
    return api.range_rank_join(api.RankedFrame.from_view("sold_parts"), x[2]).stop_after(K)


add("rgj_view_part", _view, G.family_sql("part", 3, K))


def _rollup(s, d):
    from pyspark.sql import Window as W

    x = lists(s, d, "customer", 3)
    scored = bulk.grades_by_key(x).select("key", bulk.worst(bulk.resolve("sum"), 3).alias("score"))
    c = G.table(s, d, "customer").select(F.col("c_custkey").alias("key"), "c_nationkey")
    r = F.row_number().over(W.partitionBy("c_nationkey").orderBy(F.col("score").desc(), "key"))
    return scored.join(c, "key").withColumn("r", r).where("r <= 3").select(F.col("c_nationkey").alias("nation"), F.col("r").cast("bigint").alias("rank_out"), "key", "score")


add("rgj_nation_rollup", _rollup, f"SELECT nation, rank_out, key, score FROM (SELECT c_nationkey AS nation, key, score, row_number() OVER (PARTITION BY c_nationkey ORDER BY score DESC, key) AS rank_out FROM ({G.score_sql([G.list_sql('customer', i) for i in (1, 2, 3)])}) JOIN customer ON c_custkey = key) WHERE rank_out <= 3")

# features -----------------------------------------------------------------
for _m, _k in ((2, 5), (3, 5), (3, 20), (4, 20), (5, 20), (6, 20), (6, 100)):
    add(f"emb_q_m{_m}_k{_k}", lambda s, d, m=_m, k=_k: api.rank_pipeline(lists(s, d, "feature", m), p=2).stop_after(k), G.topk_sql([G.feature_sql(i) for i in range(1, _m + 1)], _k))
add("nn_rank_feature1", lambda s, d: with_rank(stored(s, d, "feature", 1)), f"SELECT key, grade, row_number() OVER (ORDER BY grade DESC, key) AS rank FROM ({G.feature_sql(1)})")


def _pruned_nn(s, d):
    from ..sources.nn import nearest_pruned

    return nearest_pruned(G.table(s, d, "embeddings"), "vec_id", "embedding", G.query_vector(s, d), 0, 32, K)


add("nn_pruned_feature1", _pruned_nn, f"SELECT row_number() OVER (ORDER BY grade DESC, key) AS rank_out, key, grade AS score FROM ({G.feature_sql(1)}) ORDER BY grade DESC, key LIMIT {K}")


def _batch_all(s, d):
    """Every row is a query: blocks of queries against blocks of rows."""
    from ..sources.nn import all_neighbours

    return all_neighbours(G.table(s, d, "embeddings"), "vec_id", "embedding", [(0, 32), (32, 48), (48, 57)], K)


def _batch_sql() -> str:
    terms = []
    for a, b in ((0, 32), (32, 48), (48, 57)):
        pair = f"list_zip(CAST(e.embedding[{a + 1}:{b}] AS DOUBLE[]), CAST(q.embedding[{a + 1}:{b}] AS DOUBLE[]))"
        total = f"list_reduce(list_prepend(0.0::DOUBLE, list_transform({pair}, lambda p: (p[1] - p[2]) * (p[1] - p[2]))), lambda x, y: x + y)"
        terms.append(f"CAST(floor(1000000.0 / (1.0 + sqrt({total})) + 0.5) AS BIGINT)")
    inner = f"SELECT q.vec_id AS query_id, e.vec_id AS key, {' + '.join(terms)} AS score FROM embeddings e, embeddings q"
    return f"SELECT query_id, rank_out, key, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, key) AS rank_out FROM ({inner})) WHERE rank_out <= {K}"


add("emb_q_batch", _batch_all, _batch_sql())

# baselines ----------------------------------------------------------------
for _name, _run in {
    "mw": lambda x: api.multiway_rank_join(x, K),
    "naive": lambda x: bulk.naive(x, K),
    "cutoff": lambda x: baselines.cutoff_topk(x, K),
}.items():
    topk(f"{_name}_part_k20", "part", 3, _run)
for _name, _run in {
    "ta": lambda x: baselines.ta_topk(x, K),
    "fa": lambda x: baselines.fa_topk(x, K),
    "ca": lambda x: baselines.ca_topk(x, K),
    "multistep": lambda x: baselines.multistep_topk(x, K),
    "quick_combine": lambda x: baselines.quick_combine_topk(x, K),
}.items():
    topk(f"{_name}_part_k20", "part", 3, _run, source=indexed)
topk("mw_customer_k20", "customer", 3, lambda x: api.multiway_rank_join(x, K))
add("algorithm_properties", lambda s, d: baselines.properties(s), """SELECT * FROM (VALUES ('FA', true, false, 'key'), ('TA', true, false, 'key'), ('multi-step', true, false, 'key'), ('quick-combine', true, false, 'key'),
    ('stream-combine', false, true, 'key'), ('NRA', false, false, 'key'), ('best-first', false, true, 'general'), ('range-graded', false, true, 'key'), ('multi-way', false, false, 'key'))
    AS t(algorithm, needs_random_access, pipelined, join_condition)""")

# best-first joins ---------------------------------------------------------


def _cents(c: str):
    return F.round(F.col(c) * 100).cast("bigint")


def _orders_lineitem(s, d):
    o = G.table(s, d, "orders").select("o_orderkey", _cents("o_totalprice").alias("o_grade"))
    li = G.table(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", _cents("l_extendedprice").alias("l_grade"), F.col("l_quantity").cast("bigint").alias("l_qty"))
    return o, li


_LK = ["l_linenumber", "l_partkey", "l_suppkey", "l_grade", "l_qty"]


def _jstar_ol(s, d):
    o, li = _orders_lineitem(s, d)
    return best_first_join([o, li], ["o_grade", "l_grade"], [["o_orderkey"], _LK], F.col("o_orderkey") == F.col("l_orderkey"), K)


_C = "CAST(round({} * 100) AS BIGINT)"
_OL = f"SELECT o_orderkey, o_custkey, {_C.format('o_totalprice')} AS o_grade FROM orders"
_LI = f"SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, {_C.format('l_extendedprice')} AS l_grade, CAST(l_quantity AS BIGINT) AS l_qty FROM lineitem"


def _top_sql(source: str, names: list[str], score: str) -> str:
    n = ", ".join(names)
    return f"SELECT row_number() OVER (ORDER BY score DESC, {n}) AS rank_out, {n}, score FROM (SELECT {n}, {score} AS score FROM {source}) ORDER BY score DESC, {n} LIMIT {K}"


add("jstar_orders_lineitem", _jstar_ol, _top_sql(f"({_OL}) JOIN ({_LI}) ON o_orderkey = l_orderkey", ["o_orderkey", *_LK], "o_grade + l_grade"))


def _plain_ol(s, d):
    from ..operators.bestfirst import plain_join_topk

    o, li = _orders_lineitem(s, d)
    return plain_join_topk([o, li], ["o_grade", "l_grade"], [["o_orderkey"], _LK], F.col("o_orderkey") == F.col("l_orderkey"), K)


add("plain_orders_lineitem", _plain_ol, SQL["jstar_orders_lineitem"])


def _jstar_nation(s, d):
    c = G.table(s, d, "customer").select("c_custkey", "c_nationkey", (_cents("c_acctbal") + 100000).alias("c_grade"))
    p = G.table(s, d, "supplier").select("s_suppkey", "s_nationkey", (_cents("s_acctbal") + 100000).alias("s_grade"))
    return best_first_join([c, p], ["c_grade", "s_grade"], [["c_custkey"], ["s_suppkey"]], F.col("c_nationkey") == F.col("s_nationkey"), K)


add("jstar_nation_nm", _jstar_nation, _top_sql("customer JOIN supplier ON c_nationkey = s_nationkey", ["c_custkey", "s_suppkey"], f"{_C.format('c_acctbal')} + {_C.format('s_acctbal')} + 200000"))


def _jstar_band(s, d):
    side = lambda x: G.table(s, d, "part").select(F.col("p_partkey").alias(f"key_{x}"), F.col("p_size").alias(f"size_{x}"), F.col("p_brand").alias(f"brand_{x}"), _cents("p_retailprice").alias(f"grade_{x}"))
    on = (F.col("brand_a") == F.col("brand_b")) & (F.col("key_a") < F.col("key_b")) & (F.abs(F.col("size_a") - F.col("size_b")) <= 2)
    return best_first_join([side("a"), side("b")], ["grade_a", "grade_b"], [["key_a"], ["key_b"]], on, K)


add("jstar_band_price", _jstar_band, _top_sql("(SELECT a.p_partkey AS key_a, b.p_partkey AS key_b, CAST(round(a.p_retailprice * 100) AS BIGINT) + CAST(round(b.p_retailprice * 100) AS BIGINT) AS total FROM part a JOIN part b ON a.p_brand = b.p_brand AND a.p_partkey < b.p_partkey AND abs(a.p_size - b.p_size) <= 2)", ["key_a", "key_b"], "total"))


def _jstar_theta(s, d):
    p = G.table(s, d, "supplier").select("s_suppkey", (_cents("s_acctbal") + 100000).alias("s_grade"))
    q = G.table(s, d, "part").select("p_partkey", "p_size", _cents("p_retailprice").alias("p_grade"))
    return best_first_join([p, q], ["s_grade", "p_grade"], [["s_suppkey"], ["p_partkey"]], F.col("s_suppkey") % 7 < F.col("p_size") % 7, K)


add("jstar_theta", _jstar_theta, _top_sql("supplier JOIN part ON s_suppkey % 7 < p_size % 7", ["s_suppkey", "p_partkey"], f"{_C.format('s_acctbal')} + 100000 + {_C.format('p_retailprice')}"))


def _jstar_col(s, d):
    o, li = _orders_lineitem(s, d)
    o = o.join(G.table(s, d, "orders").select(F.col("o_orderkey").alias("ok"), "o_custkey"), F.col("o_orderkey") == F.col("ok")).drop("ok")
    c = G.table(s, d, "customer").select("c_custkey", (_cents("c_acctbal") + 100000).alias("c_grade"))
    return best_first_join([c, o, li], ["c_grade", "o_grade", "l_grade"], [["c_custkey"], ["o_orderkey"], _LK], [F.col("c_custkey") == F.col("o_custkey"), F.col("o_orderkey") == F.col("l_orderkey")], K)


add("jstar_three_way_col", _jstar_col, _top_sql(f"(SELECT c_custkey, {_C.format('c_acctbal')} + 100000 AS c_grade FROM customer) JOIN ({_OL}) ON c_custkey = o_custkey JOIN ({_LI}) ON o_orderkey = l_orderkey", ["c_custkey", "o_orderkey", *_LK], "c_grade + o_grade + l_grade"))


def _event(s, d, kind, x):
    return G.table(s, d, "events").where(F.col("event_type") == kind).select(F.col("event_id").alias(f"id_{x}"), F.col("user_id").alias(f"user_{x}"), F.col("ts").alias(f"ts_{x}"), F.round(F.abs("value") * 100).cast("bigint").alias(f"grade_{x}"))


def _jstar_events(s, d):
    on = (F.col("user_a") == F.col("user_b")) & F.expr("ts_b <= ts_a AND ts_b >= ts_a - INTERVAL 1 HOUR")
    return best_first_join([_event(s, d, "purchase", "a"), _event(s, d, "click", "b")], ["grade_a", "grade_b"], [["id_a"], ["id_b"]], on, K)


_V = "CAST(round(abs({}.value) * 100) AS BIGINT)"
add("jstar_self_join_events", _jstar_events, _top_sql(f"(SELECT a.event_id AS id_a, b.event_id AS id_b, {_V.format('a')} + {_V.format('b')} AS total FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts <= a.ts AND b.ts >= a.ts - INTERVAL 1 HOUR WHERE a.event_type = 'purchase' AND b.event_type = 'click')", ["id_a", "id_b"], "total"))


def _jstar_asof(s, d):
    from .surface import asof_pairs

    pairs = asof_pairs(s, d)
    a, b = _event(s, d, "purchase", "a"), _event(s, d, "view", "b")
    a = a.join(pairs, a["id_a"] == pairs["left_id"], "left").drop("left_id")
    return best_first_join([a, b], ["grade_a", "grade_b"], [["id_a"], ["id_b"]], F.col("right_id") == F.col("id_b"), K)


_ASOF = "SELECT a.event_id AS left_id, (SELECT max((b.ts, b.event_id))[2] FROM events b WHERE b.event_type = 'view' AND b.user_id = a.user_id AND b.ts <= a.ts) AS right_id FROM events a WHERE a.event_type = 'purchase'"
add("jstar_asof_events", _jstar_asof, _top_sql(f"(SELECT x.left_id AS id_a, x.right_id AS id_b, {_V.format('a')} + {_V.format('b')} AS total FROM ({_ASOF}) x JOIN events a ON a.event_id = x.left_id JOIN events b ON b.event_id = x.right_id)", ["id_a", "id_b"], "total"))


def _jstar_part(m):
    def run(s, d):
        x = [df.select(F.col("key").alias(f"key_{i}"), F.col("grade").alias(f"grade_{i}")) for i, df in enumerate(lists(s, d, "part", m))]
        on = [F.col("key_0") == F.col(f"key_{i}") for i in range(1, m)]
        out = best_first_join(x, [f"grade_{i}" for i in range(m)], [["key_0"], *[[]] * (m - 1)], on, K)
        return out.select("rank_out", F.col("key_0").alias("key"), "score")

    return run


add("jstar_key_part", _jstar_part(2), G.family_sql("part", 2, K, match="inner"))
add("jstar_pipeline_m3_part", _jstar_part(3), G.family_sql("part", 3, K, match="inner"))
topk("jstar_cursor_pipeline_part", "part", 3, lambda x: traced.over_lists(x, lambda src: [(j, i.key, int(i.worst)) for j, i in enumerate(C.stop_after(C.best_first_pipeline(src, tie="complete_last"), K), 1)], "rank_out bigint, key bigint, score bigint"), match="inner")

# counts: the cursor against window queries over a grid of depths ------------
def _ranked_sql(i: int, family: str = "part") -> str:
    return f"SELECT key, grade, row_number() OVER (ORDER BY grade DESC, key) AS r FROM ({G.list_sql(family, i)})"


def _grid_sql(m: int, p: int = 1) -> str:
    """State of a multi-way join at every depth: d, key, w, b, seen, threshold (depth of later lists is p times the first's)."""
    factor = [1] + [p] * (m - 1)
    names = [f"l{i}" for i in range(m)]
    ctes = ", ".join(f"{n} AS MATERIALIZED ({_ranked_sql(i + 1)})" for i, n in enumerate(names))
    bottoms = ", ".join(f"(SELECT grade FROM {n} WHERE r = least(d * {f}, (SELECT max(r) FROM {n}))) AS x{i}" for i, (n, f) in enumerate(zip(names, factor, strict=True)))
    keys = " UNION ".join(f"SELECT key FROM {n}" for n in names)
    joins = " ".join(f"LEFT JOIN {n} ON {n}.key = k.key AND {n}.r <= d * {f}" for n, f in zip(names, factor, strict=True))
    w = " + ".join(f"coalesce({n}.grade, 0)" for n in names)
    b = " + ".join(f"coalesce({n}.grade, x{i})" for i, n in enumerate(names))
    seen = " + ".join(f"CASE WHEN {n}.key IS NULL THEN 0 ELSE 1 END" for n in names)
    theta = " + ".join(f"x{i}" for i in range(m))
    return f"WITH {ctes}, grid AS (SELECT d, {bottoms} FROM (SELECT r AS d FROM l0)), keys AS ({keys}), state AS (SELECT d, k.key, {w} AS w, {b} AS b, {seen} AS seen, {theta} AS theta FROM grid, keys k {joins} WHERE {seen} > 0)"


def _trace_binary(p: int):
    def run(s, d):
        def walk(sources):
            j = C.RangeRankJoin(*sources, p=p, ties="any")
            return [(i.key, i.depths[0], int(i.worst), int(i.best)) for i in C.stop_after(j, K)]

        return traced.over_lists(lists(s, d, "part", 2), walk, "key bigint, left_depth bigint, worst bigint, best bigint").groupBy("left_depth").agg(F.count(F.lit(1)).alias("reported"))

    sql = f"""{_grid_sql(2, p)}, ordered AS (
        SELECT d, key, w, row_number() OVER o AS pos, max(b) OVER (PARTITION BY d ORDER BY w DESC, b DESC, key ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING) AS later, theta
        FROM state WINDOW o AS (PARTITION BY d ORDER BY w DESC, b DESC, key)
    ), good AS (SELECT d, key, pos, min(CASE WHEN w >= greatest(coalesce(later, theta), theta) THEN 1 ELSE 0 END) OVER (PARTITION BY d ORDER BY pos) AS ok FROM ordered),
    firsts AS (SELECT key, min(d) AS left_depth FROM good WHERE ok = 1 GROUP BY key),
    best AS (SELECT left_depth, row_number() OVER (ORDER BY left_depth, key) AS j FROM firsts)
    SELECT left_depth, count(*) AS reported FROM best WHERE j <= {K} GROUP BY left_depth"""
    return run, sql


for _p in (1, 2):
    add(f"trace_rgj_binary_p{_p}", *_trace_binary(_p))


def _depth_query(op: str, column: str = "depth"):
    def run(s, d):
        m = traced.over_lists(lists(s, d, "part", 3), traced.measure(op, K), traced.METRICS)
        return m.select(F.col("depths")[0].alias("depth"))

    return run


_NRA = _grid_sql(3) + f""", ordered AS (SELECT *, row_number() OVER (PARTITION BY d ORDER BY w DESC, b DESC, key) AS pos FROM state WHERE {{}}),
    stop AS (SELECT s.d FROM (SELECT d, min(w) AS mk, count(*) AS n FROM ordered WHERE pos <= {K} GROUP BY d) s JOIN (SELECT st.d, max(CASE WHEN o.pos IS NULL OR o.pos > {K} THEN st.b END) AS rest, max(st.theta) AS theta FROM state st LEFT JOIN ordered o ON o.d = st.d AND o.key = st.key GROUP BY st.d) r ON r.d = s.d
    WHERE n = {K} AND mk >= greatest(coalesce(rest, theta), theta)) SELECT min(d) AS depth FROM stop"""
add("trace_nra_depth_k20", _depth_query("multiway"), _NRA.format("true"))
add("trace_sc_depth_k20", _depth_query("complete"), _NRA.format("seen = 3"))
_AT_STOP = "SELECT row_number() OVER (ORDER BY w DESC, b DESC, key) AS rank_out, key, {} depth FROM ordered, (SELECT min(d) AS depth FROM stop) WHERE d = depth AND pos <= {}"
add("nra_part_k20", lambda s, d: baselines.nra_topk(indexed(s, d, "part", 3), K), _NRA.format("true").replace("SELECT min(d) AS depth FROM stop", _AT_STOP.format("w AS worst, b AS best,", K)))
add("sc_part_k20", lambda s, d: baselines.stream_combine_topk(indexed(s, d, "part", 3), K), _NRA.format("seen = 3").replace("SELECT min(d) AS depth FROM stop", _AT_STOP.format("w AS score,", K)))
_THREE = ", ".join(f"l{i} AS ({_ranked_sql(i + 1)})" for i in range(3))
add("trace_fa_depth_k20", _depth_query("fa"), f"WITH {_THREE}, a AS (SELECT key, r FROM l0 UNION ALL SELECT key, r FROM l1 UNION ALL SELECT key, r FROM l2), f AS (SELECT key, max(r) AS deepest, count(*) AS n FROM a GROUP BY key) SELECT max(deepest) AS depth FROM (SELECT deepest FROM f WHERE n = 3 ORDER BY deepest LIMIT {K})")
add("trace_ta_depth_k20", _depth_query("ta"), f"""WITH {_THREE}, s AS ({G.score_sql([G.list_sql('part', i) for i in (1, 2, 3)])}), a AS (SELECT key, min(r) AS first FROM (SELECT key, r FROM l0 UNION ALL SELECT key, r FROM l1 UNION ALL SELECT key, r FROM l2) GROUP BY key),
    b AS (SELECT l0.r AS d, l0.grade + l1.grade + l2.grade AS theta FROM l0 JOIN l1 ON l1.r = l0.r JOIN l2 ON l2.r = l0.r ),
    k AS (SELECT d, theta, (SELECT score FROM s JOIN a USING (key) WHERE first <= d ORDER BY score DESC LIMIT 1 OFFSET {K - 1}) AS kth FROM b) SELECT min(d) AS depth FROM k WHERE kth >= theta""")


def _buffer_by_depth(s, d):
    def walk(sources):
        seen: set = set()
        out = []
        while items := [item for x in sources if (item := x.next()) is not None]:
            seen.update(item.key for item in items)
            out.append((len(out) + 1, len(seen)))
        return out

    return traced.over_lists(lists(s, d, "part", 3), walk, "depth bigint, met bigint")


add("trace_nra_buffer_by_depth", _buffer_by_depth, f"""WITH {_THREE}, a AS (SELECT key, r FROM l0 UNION ALL SELECT key, r FROM l1 UNION ALL SELECT key, r FROM l2),
    f AS (SELECT first, count(*) AS n FROM (SELECT min(r) AS first FROM a GROUP BY key) GROUP BY first)
    SELECT r AS depth, CAST(sum(coalesce(n, 0)) OVER (ORDER BY r) AS BIGINT) AS met FROM (SELECT DISTINCT r FROM a) LEFT JOIN f ON first = r""")


def _synthetic(s: SparkSession, n: int, reverse: bool) -> list[DataFrame]:
    a = s.range(1, n + 1).select(F.col("id").alias("key"), (F.lit(n + 1) - F.col("id")).alias("grade"))
    return [a, s.range(1, n + 1).select(F.col("id").alias("key"), F.col("id").alias("grade")) if reverse else a]


def _worst_case(s, d):
    out = None
    for n in (4, 8, 16, 32):
        def walk(src, n=n):
            j = C.RangeRankJoin(*[C.Source(x.rows) for x in src], ties="any")
            first = j.next()
            b = C.BestFirst([C.Source(x.rows) for x in src], tie="complete_last")
            b.next()
            return [(n, first.depths[0], j.max_buffer, b.max_buffer, 2 * b.max_buffer)]

        part = traced.over_lists(_synthetic(s, n, True), walk, "n bigint, depth bigint, range_buffer bigint, best_first_states bigint, best_first_tuples bigint")
        out = part if out is None else out.unionByName(part)
    return out


add("trace_worst_case_n", _worst_case, "SELECT n, n AS depth, n AS range_buffer, 2 * n - 1 AS best_first_states, 4 * n - 2 AS best_first_tuples FROM (VALUES (4::BIGINT), (8), (16), (32)) t(n)")


def _best_case(s, d):
    def walk(src):
        out = []
        for k in range(2, 8):
            j = C.RangeRankJoin(*[C.Source(x.rows) for x in src], ties="any")
            C.stop_after(j, k)
            b = C.BestFirst([C.Source(x.rows) for x in src])
            C.stop_after(b, k)
            out.append((k, len(j.waiting), b.max_buffer))
        return out

    return traced.over_lists(_synthetic(s, 20, False), walk, "k bigint, range_buffer bigint, best_first_states bigint")


add("trace_best_case_n", _best_case, "SELECT k, 0::BIGINT AS range_buffer, 2 * k AS best_first_states FROM range(2, 8) t(k)")


def _worked_example(s, d):
    rows = [[(1, 10), (2, 5), (3, 4), (4, 3)], [(2, 5), (3, 4), (4, 3), (1, 1)]]
    inputs = [s.createDataFrame(r, "key bigint, grade bigint") for r in rows]
    return traced.over_lists(inputs, lambda src: [(i.key, int(i.worst), int(i.best), i.depths[0]) for i in C.stop_after(C.RangeRankJoin(*src, ties="any"), 4)], "key bigint, worst bigint, best bigint, depth bigint")


add("trace_paper_example", _worked_example, "SELECT * FROM (VALUES (1::BIGINT, 10::BIGINT, 14::BIGINT, 2::BIGINT), (2, 10, 10, 2), (3, 8, 8, 3), (4, 6, 6, 4)) t(key, worst, best, depth)")


# experiments: counts of the whole studies, each in one task over the lists ----------
_COUNTS = "plan string, m int, k int, accesses bigint, pages bigint, random_accesses bigint, max_buffer bigint"


def _by_run(cases: list[tuple]) -> list[tuple]:
    """Cases of a pipelined operator that differ in k alone as one: (label, operator, lists to use, ks, p, options)."""
    runs: dict[str, tuple] = {}
    for label, op, which, k, p, how in cases:
        runs.setdefault(repr((label, op, which, p, how, op in traced.PIPELINED or k)), (label, op, which, [], p, how))[3].append(k)
    return list(runs.values())


def _by_lists(runs: list[tuple]) -> list[tuple]:
    """Runs whose lists are the first lists of another's, with equal options, as one: (label, operator, lists to use, [(m, ks)], p, options)."""
    out: list[tuple] = []
    for label, op, which, ks, p, how in sorted(runs, key=lambda r: -len(r[2])):
        same = (label, op, p, how)
        found = next((o for o in out if op in traced.COUNTED and (o[0], o[1], o[4], o[5]) == same and o[2][: len(which)] == which and (isinstance(p, (int, str)) or o[2] == which)), None)
        if found:
            found[3].append((len(which), ks))
        else:
            out.append((label, op, which, [(len(which), ks)], p, how))
    return out


def _study(family: str, m: int, cases: list[tuple]) -> Query:
    """``cases``: (label, operator, lists to use, k, p, options); runs that share no pass over the lists are tasks of their own, a pipelined operator runs once for all its k."""

    def walk(label, op, wanted, p, how):
        counts = traced.shared(op, wanted, p, **how)
        return lambda sources: [(f"{label} {r[0].removeprefix(op)}".strip(), r[1], r[2], r[4], r[5], r[6], r[7]) for r in counts(sources)]

    runs = [(which, walk(label, op, wanted, p, how)) for label, op, which, wanted, p, how in _by_lists(_by_run(cases))]
    return lambda s, d: traced.over_runs(together(s, d, family, m), runs, _COUNTS, norm=family != "feature")


_FROZEN = {"ranges": "frozen", "ties": "any", "unresolved": "resolve"}
_KS = (5, 10, 20, 40, 60, 80, 100)
_FAMILIES = (("part", 3), ("customer", 3), ("feature", 3))


def _union(parts: list[Query]) -> Query:
    def run(s, d):
        out = None
        for label, q in parts:
            part = q(s, d).withColumn("lists", F.lit(label))
            out = part if out is None else out.unionByName(part)
        return out

    return run


_E0 = [(n, op, (0, 1, 2), k, p, how) for k in (5, 20, 50) for n, op, p, how in (("p=1", "range", 1, _FROZEN), ("p=3 on top", "range", [1, 3], _FROZEN), ("multi-way", "multiway", 1, {}))]
_E1 = [(op, op, (0, 1, 2), k, p, how) for k in _KS for op, p, how in (("range", 2, _FROZEN), ("best_first_pipeline", 1, {}), ("multiway", 1, {}))]
_E3 = [(f"p={p}", "range", (0, 1, 2), k, [1, p], _FROZEN) for k in _KS for p in (1, 2, 3, 4)]


def _e2(top: int) -> list[tuple]:
    return [(op, op, tuple(range(m)), 20, p, how) for m in range(2, top + 1) for op, p, how in (("range", 2, _FROZEN), ("best_first_pipeline", 1, {}), ("multiway", 1, {}))]


def _pipeline_sql(plans: dict[str, list[int]], ks: Sequence[int]) -> str:
    """Rows (plan, k, accesses, edges) of frozen pipelines over three lists, from the states at all depths.

    A level is a table of the objects a join reports: place, key, range at that time
    and the depths at which it is reported; the lists are read p times as deep on the right.
    """
    ctes = [f"l{i} AS MATERIALIZED ({_ranked_sql(i + 1)})" for i in range(3)]
    ctes.append("c AS MATERIALIZED (SELECT r AS rk, key, grade AS w, grade AS b FROM l0)")

    def level(name: str, left: str, right: str, p: int) -> None:
        ctes.extend([
            f"{name}_lb AS (SELECT rk, min(b) OVER (ORDER BY rk) AS lb FROM {left})",
            f"{name}_g AS (SELECT d, coalesce(lb, 0) AS lb, coalesce(grade, 0) AS rb FROM (SELECT r AS d FROM l0) LEFT JOIN {name}_lb ON rk = d LEFT JOIN {right} ON r = d * {p})",
            f"{name}_o AS (SELECT key, rk, w, b, r, grade FROM {left} FULL JOIN {right} USING (key))",
            f"{name}_s AS (SELECT d, key, CASE WHEN rk <= d THEN w ELSE 0 END + CASE WHEN r <= d * {p} THEN grade ELSE 0 END AS w, CASE WHEN rk <= d THEN b ELSE lb END + CASE WHEN r <= d * {p} THEN grade ELSE rb END AS b, lb + rb AS theta FROM {name}_g, {name}_o WHERE rk <= d OR r <= d * {p})",
            f"{name}_n AS (SELECT *, row_number() OVER (PARTITION BY d ORDER BY w DESC, b DESC, key) AS pos, max(b) OVER (PARTITION BY d ORDER BY w DESC, b DESC, key ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING) AS later FROM {name}_s)",
            f"{name}_k AS (SELECT d, key, w, b, min(CASE WHEN w >= greatest(coalesce(later, theta), theta) THEN 1 ELSE 0 END) OVER (PARTITION BY d ORDER BY pos) AS ok FROM {name}_n)",
            f"{name} AS MATERIALIZED (SELECT row_number() OVER (ORDER BY d, w DESC, b DESC, key) AS rk, * FROM (SELECT key, min(d) AS d, arg_min(w, d) AS w, arg_min(b, d) AS b FROM {name}_k WHERE ok = 1 GROUP BY key))",
        ])

    level("j", "c", "l1", 1)
    tops = []
    for n, (plan, factors) in enumerate(plans.items()):
        level(f"t{n}", "j", "l2", factors[1])
        tops += [f"SELECT '{plan}' AS plan, {k} AS k, 2 * j.d + least({factors[1]} * t.d, (SELECT max(r) FROM l2)) AS accesses, 2 * j.d + t.d + least({factors[1]} * t.d, (SELECT max(r) FROM l2)) AS edges FROM t{n} t JOIN j ON j.rk = t.d WHERE t.rk = {k}" for k in ks]
    return f"WITH {', '.join(ctes)} " + " UNION ALL ".join(tops)


def _edge_study(cases: list[tuple]) -> Query:
    def walk(sources):
        rows = [x.rows for x in sources]
        out = []
        for label, op, which, k, p, how in cases:
            r = traced.measure(op, k, p, **how)([C.Source(rows[i]) for i in which])[0]
            out.append((label, k, r[4], sum(r[9]) if r[9] else r[4]))
        return out

    return lambda s, d: traced.over_lists(lists(s, d, "part", 3), walk, "plan string, k int, accesses bigint, edges bigint")


_MW = " UNION ALL ".join(f"SELECT 'multi-way' AS plan, {k} AS k, 3 * depth AS accesses, 3 * depth AS edges FROM ({_NRA.format('true').replace(f'pos <= {K}', f'pos <= {k}').replace(f'o.pos > {K}', f'o.pos > {k}').replace(f'n = {K}', f'n = {k}')})" for k in (5, 20, 50))
add("exp_e0_plans", _edge_study(_E0), f"SELECT * FROM ({_pipeline_sql({'p=1': [1, 1], 'p=3 on top': [1, 3]}, (5, 20, 50))}) UNION ALL {_MW}")
add("exp_e3_p_sweep", _edge_study(_E3), _pipeline_sql({f"p={p}": [1, p] for p in (1, 2, 3, 4)}, _KS))
QUERIES["exp_e0_plans_buffers"] = _union([(f, _study(f, m, _E0)) for f, m in (("part", 3), ("feature", 3))])
QUERIES["exp_e1_operators_by_k"] = _union([(f, _study(f, m, _E1)) for f, m in _FAMILIES])
QUERIES["exp_e2_operators_by_m"] = _union([(f, _study(f, m, _e2(m))) for f, m in (("part", 6), ("customer", 6), ("user", 5), ("feature", 6))])
QUERIES["exp_e3_p_sweep_buffers"] = _union([(f, _study(f, m, _E3)) for f, m in (("part", 3), ("customer", 3))])
QUERIES["exp_e4_p_by_m"] = _union([(f, _study(f, 6, [(f"p={p}", "range", tuple(range(m)), 20, p, _FROZEN) for m in range(2, 7) for p in (1, 2, "by_stage")])) for f in ("part", "customer")])
_PAIRS = [(a, b, *(i for i in range(4) if i not in (a, b))) for a in range(4) for b in range(a + 1, 4)]
QUERIES["exp_e5_orders"] = _study("part", 4, [("".join(str(i + 1) for i in o), "range", o, 20, 2, _FROZEN) for o in _PAIRS])
QUERIES["exp_e6_orders_best_first"] = _study("part", 4, [("".join(str(i + 1) for i in o), "best_first_pipeline", o, 20, 1, {}) for o in _PAIRS])


def _measures(s, d):
    """What local ranking costs (leaf accesses over those of the multi-way join), how input orders spread (most over fewest accesses), for both pipelined operators."""
    orders = exp("exp_e5_orders", s, d).withColumn("op", F.lit("range")).unionByName(exp("exp_e6_orders_best_first", s, d).withColumn("op", F.lit("best_first")))
    spread = orders.groupBy("op").agg((F.max("accesses") / F.min("accesses")).alias("value")).select(F.concat(F.lit("order spread, "), "op").alias("measure"), "value")
    plans = exp("exp_e0_plans", s, d)
    mw = plans.where("plan = 'multi-way'").select("k", F.col("accesses").alias("least"))
    local = plans.where("plan <> 'multi-way'").join(F.broadcast(mw), "k").select(F.concat_ws(", ", F.lit("local ranking"), "plan", F.concat(F.lit("k="), "k")).alias("measure"), (F.col("edges") / F.col("least")).alias("value"))  # a row per k
    return spread.unionByName(local)


def exp(name: str, s, d) -> DataFrame:
    return QUERIES[name](s, d)


QUERIES["exp_measures_overhead_and_spread"] = _measures


def _estimates(s, d):
    """Estimated share of the lists that a multi-way join reads, and the share it does read."""
    rows = []
    for family, m in (("part", 3), ("customer", 3), ("feature", 3)):
        x = indexed(s, d, family, m)
        cost = baselines.Cost()
        baselines.nra_topk(x, K, cost=cost)
        n = bulk.statistics(x).largest
        rows.append((family, m, float(bulk.estimate_depth(x, K)), max(cost.depths) / n))
    return s.createDataFrame(rows, "lists string, m int, estimated double, read double")


QUERIES["depth_estimate"] = _estimates


def _depths(s, d):
    def walk(sources):
        rows = [x.rows for x in sources]
        return [(op, traced.measure(op, K)([C.Source(r) for r in rows])[0][8][0]) for op in ("multiway", "complete", "fa", "ta")]

    return traced.over_lists(lists(s, d, "part", 3), walk, "plan string, depth bigint")


add("exp_e10_depths", _depths, " UNION ALL ".join(f"SELECT '{op}' AS plan, depth FROM ({SQL[f'trace_{n}_depth_k20']})" for op, n in (("multiway", "nra"), ("complete", "sc"), ("fa", "fa"), ("ta", "ta"))))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pipeline of three lists of parts with balancing factor 2, the best 20."""
    return QUERIES["rgj_pipeline_m3_part"](spark, sf_dir)


