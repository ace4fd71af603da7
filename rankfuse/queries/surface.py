"""Queries of the relational surface around the ranked joins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.udfs import kth_largest, root_grade
from ..operators import bulk, relational
from ..sources import catalog as G
from ..sources.ranked import from_expr, normalise, read_banded, shared_folder, with_rank, write_banded

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
T = G.table


def op(name: str, sql: str | None = None):
    def keep(f: Query) -> Query:
        QUERIES[f"op_{name}"] = f
        if sql:
            SQL[f"op_{name}"] = " ".join(sql.split())
        return f

    return keep


def cents(c: str):
    return F.round(F.col(c) * 100).cast("bigint")


C = "CAST(round({} * 100) AS BIGINT)"


@op("scan_pushdown", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_quantity >= 45 AND l_shipdate >= TIMESTAMP '1997-01-01'")
def _(s, d):
    return T(s, d, "lineitem").where((F.col("l_quantity") >= 45) & (F.col("l_shipdate") >= F.lit("1997-01-01").cast("timestamp_ntz"))).select("l_orderkey", "l_partkey", "l_quantity")


@op("filter_predicates", "SELECT p_partkey, p_name FROM part WHERE p_size IN (1, 5, 9) AND p_type LIKE '%DIUM%' AND p_retailprice BETWEEN 900 AND 1500 AND p_brand IS NOT NULL")
def _(s, d):
    return T(s, d, "part").where(F.col("p_size").isin(1, 5, 9) & F.col("p_type").like("%DIUM%") & F.col("p_retailprice").between(900, 1500) & F.col("p_brand").isNotNull()).select("p_partkey", "p_name")


@op("project_grades", f"SELECT p_partkey AS key, {C.format('p_retailprice')} AS grade, {C.format('p_retailprice')} * 3 + p_size AS weighted FROM part")
def _(s, d):
    return T(s, d, "part").select(F.col("p_partkey").alias("key"), cents("p_retailprice").alias("grade"), (cents("p_retailprice") * 3 + F.col("p_size")).alias("weighted"))


@op("normalise", f"SELECT p_partkey AS key, CAST({C.format('p_retailprice')} * 1000000 // (SELECT max({C.format('p_retailprice')}) FROM part) AS BIGINT) AS grade FROM part")
def _(s, d):
    return normalise(from_expr(T(s, d, "part"), "p_partkey", C.format("p_retailprice")))


@op("join_inner", "SELECT o_orderkey, c_custkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_totalprice > 100000")
def _(s, d):
    return T(s, d, "orders").where("o_totalprice > 100000").join(T(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_custkey", "c_name")


@op("join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey AND o_orderpriority = '1-URGENT' GROUP BY c_custkey")
def _(s, d):
    return T(s, d, "customer").join(T(s, d, "orders").where("o_orderpriority = '1-URGENT'"), F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@op("join_full", "SELECT coalesce(a.user_id, b.user_id) AS user_id, a.n AS errors, b.n AS signups FROM (SELECT user_id, count(*) AS n FROM events WHERE event_type = 'error' AND value > 90 GROUP BY 1) a FULL JOIN (SELECT user_id, count(*) AS n FROM events WHERE event_type = 'signup' AND value > 90 GROUP BY 1) b ON a.user_id = b.user_id")
def _(s, d):
    e = T(s, d, "events").where("value > 90")
    n = lambda kind, name: e.where(F.col("event_type") == kind).groupBy("user_id").agg(F.count(F.lit(1)).alias(name))
    return n("error", "errors").join(n("signup", "signups"), "user_id", "full")


@op("join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def _(s, d):
    return T(s, d, "customer").join(T(s, d, "orders").where("o_totalprice > 300000"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey")


@op("join_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def _(s, d):
    return T(s, d, "customer").join(T(s, d, "orders").where("o_totalprice > 300000"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey")


@op("join_broadcast", "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")
def _(s, d):
    return T(s, d, "nation").join(F.broadcast(T(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", "r_name")


@op("join_sortmerge", "SELECT l_partkey, sum(l_linenumber)::BIGINT AS total FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderstatus = 'F' GROUP BY l_partkey")
def _(s, d):
    return T(s, d, "lineitem").hint("merge").join(T(s, d, "orders").where("o_orderstatus = 'F'"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("l_partkey").agg(F.sum(F.col("l_linenumber").cast("bigint")).alias("total"))


@op("join_hash", "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand")
def _(s, d):
    return T(s, d, "lineitem").join(T(s, d, "part").hint("shuffle_hash"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))


@op("join_salted", "SELECT l_suppkey, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY l_suppkey")
def _(s, d):
    return relational.salted_join(T(s, d, "lineitem").withColumnRenamed("l_suppkey", "s_suppkey"), T(s, d, "supplier"), "s_suppkey").groupBy(F.col("s_suppkey").alias("l_suppkey")).agg(F.count(F.lit(1)).alias("n"))


@op("join_range", "SELECT p.p_partkey, r.r_regionkey FROM part p JOIN region r ON p.p_size BETWEEN r.r_regionkey * 8 AND r.r_regionkey * 8 + 10")
def _(s, d):
    ranges = T(s, d, "region").select("r_regionkey", (F.col("r_regionkey") * 8).alias("low"), (F.col("r_regionkey") * 8 + 10).alias("high"))
    return relational.range_join(T(s, d, "part").select("p_partkey", "p_size"), "p_size", ranges, "low", "high", 10).select("p_partkey", "r_regionkey")


def asof_pairs(s, d):
    e = T(s, d, "events").select("event_id", "ts", "user_id", "event_type")
    return relational.asof_join(e.where("event_type = 'purchase'"), e.where("event_type = 'view'"), "user_id", "ts", "event_id", "event_id")


@op("join_asof", "SELECT a.event_id AS left_id, (SELECT max((b.ts, b.event_id))[2] FROM events b WHERE b.event_type = 'view' AND b.user_id = a.user_id AND b.ts <= a.ts) AS right_id FROM events a WHERE a.event_type = 'purchase'")
def _(s, d):
    return asof_pairs(s, d)


@op("join_interval", "SELECT a.event_id AS id_a, b.event_id AS id_b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts <= a.ts AND b.ts >= a.ts - INTERVAL 30 MINUTE WHERE a.event_type = 'purchase' AND b.event_type = 'click'")
def _(s, d):
    e = T(s, d, "events")
    side = lambda kind, x: e.where(F.col("event_type") == kind).select(F.col("user_id").alias(f"user_{x}"), F.col("ts").alias(f"ts_{x}"), F.col("event_id").alias(f"id_{x}"))
    return relational.interval_join(side("purchase", "a"), side("click", "b").withColumnRenamed("user_b", "user_a"), "user_a", "ts_a", "ts_b", 1800).select("id_a", "id_b")


@op("join_theta", "SELECT s_suppkey, n_nationkey FROM supplier, nation WHERE s_suppkey % 11 < n_nationkey % 3")
def _(s, d):
    return T(s, d, "supplier").join(T(s, d, "nation"), F.col("s_suppkey") % 11 < F.col("n_nationkey") % 3).select("s_suppkey", "n_nationkey")


@op("join_cross", "SELECT r_regionkey, n_nationkey FROM region CROSS JOIN nation")
def _(s, d):
    return T(s, d, "region").crossJoin(T(s, d, "nation")).select("r_regionkey", "n_nationkey")


@op("join_lateral", "SELECT n_nationkey, s_suppkey FROM (SELECT n_nationkey, s_suppkey, row_number() OVER (PARTITION BY n_nationkey ORDER BY s_acctbal DESC, s_suppkey) AS r FROM nation JOIN supplier ON s_nationkey = n_nationkey) WHERE r <= 2")
def _(s, d):
    best = T(s, d, "supplier").where(F.col("s_nationkey") == F.col("n_nationkey").outer()).orderBy(F.col("s_acctbal").desc(), "s_suppkey").limit(2).select("s_suppkey")
    return T(s, d, "nation").lateralJoin(best).select("n_nationkey", "s_suppkey")


@op("agg_group", f"SELECT l_returnflag, l_linestatus, sum({C.format('l_extendedprice')})::BIGINT AS revenue, count(*) AS n, max(l_quantity) AS most FROM lineitem GROUP BY 1, 2")
def _(s, d):
    return T(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.sum(cents("l_extendedprice")).alias("revenue"), F.count(F.lit(1)).alias("n"), F.max("l_quantity").alias("most"))


@op("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
def _(s, d):
    return T(s, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@op("agg_filtered", "SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(*) FILTER (event_type = 'view') AS views FROM events GROUP BY 1")
def _(s, d):
    return T(s, d, "events").groupBy("user_id").agg(F.expr("count(*) FILTER (WHERE event_type = 'click')").alias("clicks"), F.count_if(F.col("event_type") == "view").alias("views"))


@op("agg_rollup", "SELECT p_brand, p_size, count(*) AS n FROM part GROUP BY ROLLUP (p_brand, p_size)")
def _(s, d):
    return T(s, d, "part").rollup("p_brand", "p_size").agg(F.count(F.lit(1)).alias("n"))


@op("agg_cube", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def _(s, d):
    return T(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@op("agg_grouping_sets", "SELECT c_nationkey, c_mktsegment, count(*) AS n FROM customer GROUP BY GROUPING SETS ((c_nationkey), (c_mktsegment))")
def _(s, d):
    return T(s, d, "customer").groupingSets([("c_nationkey",), ("c_mktsegment",)], "c_nationkey", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@op("agg_pivot", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'error') AS error FROM events GROUP BY 1")
def _(s, d):
    return T(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "error"]).agg(F.count(F.lit(1))).na.fill(0)


@op("win_rank_family", "SELECT p_partkey, rank() OVER w AS r, dense_rank() OVER w AS dr, row_number() OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey) AS rn, percent_rank() OVER w AS pr, cume_dist() OVER w AS cd FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size)")
def _(s, d):
    w = W.partitionBy("p_brand").orderBy("p_size")
    n = W.partitionBy("p_brand").orderBy("p_size", "p_partkey")
    return T(s, d, "part").select("p_partkey", F.rank().over(w).cast("bigint").alias("r"), F.dense_rank().over(w).cast("bigint").alias("dr"), F.row_number().over(n).cast("bigint").alias("rn"), F.percent_rank().over(w).alias("pr"), F.cume_dist().over(w).alias("cd"))


@op("win_lag_lead", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id, 2) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _(s, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return T(s, d, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id", 2).over(w).alias("after"))


@op("win_running", f"SELECT o_orderkey, sum({C.format('o_totalprice')}) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING)::BIGINT AS total FROM orders")
def _(s, d):
    w = W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(W.unboundedPreceding, 0)
    return T(s, d, "orders").select("o_orderkey", F.sum(cents("o_totalprice")).over(w).alias("total"))


@op("win_suffix_max", "SELECT event_id, max(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING) AS later FROM events")
def _(s, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(1, W.unboundedFollowing)
    return T(s, d, "events").select("event_id", F.max("event_id").over(w).alias("later"))


@op("win_range_frame", "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near FROM part")
def _(s, d):
    return T(s, d, "part").select("p_partkey", F.count(F.lit(1)).over(W.partitionBy("p_brand").orderBy("p_size").rangeBetween(-2, 2)).alias("near"))


@op("win_ntile", "SELECT c_custkey, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS quarter FROM customer")
def _(s, d):
    return T(s, d, "customer").select("c_custkey", F.ntile(4).over(W.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")).cast("bigint").alias("quarter"))


@op("topk", f"SELECT o_orderkey, {C.format('o_totalprice')} AS cents FROM orders ORDER BY cents DESC, o_orderkey LIMIT 25")
def _(s, d):
    return T(s, d, "orders").select("o_orderkey", cents("o_totalprice").alias("cents")).orderBy(F.col("cents").desc(), "o_orderkey").limit(25)


@op("topk_per_group", "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")
def _(s, d):
    r = F.row_number().over(W.partitionBy("o_custkey").orderBy(F.col("o_totalprice").desc(), "o_orderkey"))
    return T(s, d, "orders").withColumn("r", r).where("r <= 3").select("o_custkey", "o_orderkey")


@op("topk_ties", "SELECT p_partkey, p_size FROM (SELECT *, rank() OVER (PARTITION BY p_brand ORDER BY p_size DESC) AS r FROM part) WHERE r <= 3")
def _(s, d):
    return T(s, d, "part").withColumn("r", F.rank().over(W.partitionBy("p_brand").orderBy(F.col("p_size").desc()))).where("r <= 3").select("p_partkey", "p_size")


@op("limit_offset", "SELECT c_custkey FROM customer ORDER BY c_custkey LIMIT 10 OFFSET 30")
def _(s, d):
    return T(s, d, "customer").select("c_custkey").orderBy("c_custkey").offset(30).limit(10)


@op("union", "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")
def _(s, d):
    return T(s, d, "customer").select(F.col("c_nationkey").alias("k")).unionByName(T(s, d, "supplier").select(F.col("s_nationkey").alias("k"))).distinct()


@op("intersect", "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier")
def _(s, d):
    return T(s, d, "customer").select(F.col("c_nationkey").alias("k")).intersect(T(s, d, "supplier").select("s_nationkey"))


@op("except", "SELECT n_nationkey AS k FROM nation EXCEPT SELECT s_nationkey FROM supplier WHERE s_acctbal > 9000")
def _(s, d):
    return T(s, d, "nation").select(F.col("n_nationkey").alias("k")).subtract(T(s, d, "supplier").where("s_acctbal > 9000").select("s_nationkey"))


@op("fn_string", "SELECT p_partkey, lower(p_name) AS a, split_part(p_type, ' ', 1) AS b, length(p_name) AS c, strpos(p_name, 'a') AS d, translate(p_brand, '#', '-') AS e, substr(p_type, 2, 4) AS f FROM part")
def _(s, d):
    return T(s, d, "part").select("p_partkey", F.lower("p_name").alias("a"), F.split_part("p_type", F.lit(" "), F.lit(1)).alias("b"), F.length("p_name").cast("bigint").alias("c"), F.instr("p_name", "a").cast("bigint").alias("d"), F.translate("p_brand", "#", "-").alias("e"), F.substring("p_type", 2, 4).alias("f"))


@op("fn_date", "SELECT o_orderkey, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, year(o_orderdate) AS y FROM orders")
def _(s, d):
    return T(s, d, "orders").select("o_orderkey", F.datediff("o_orderdate", F.lit("1992-01-01").cast("date")).cast("bigint").alias("days"), F.trunc("o_orderdate", "month").alias("month"), F.year("o_orderdate").cast("bigint").alias("y"))


@op("fn_math", "SELECT l_orderkey, l_linenumber, l_partkey, CAST(floor(sqrt(l_quantity) * 1000) AS BIGINT) AS a, least(l_quantity, 10) AS b, greatest(l_discount, 0.05) AS c FROM lineitem")
def _(s, d):
    return T(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.floor(F.sqrt("l_quantity") * 1000).cast("bigint").alias("a"), F.least("l_quantity", F.lit(10.0)).alias("b"), F.greatest("l_discount", F.lit(0.05)).alias("c"))


@op("fn_array", "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS positive, CAST(floor(list_reduce(list_prepend(0.0::DOUBLE, CAST(embedding[1:8] AS DOUBLE[])), lambda a, b: a + b) * 1000) AS BIGINT) AS head FROM embeddings")
def _(s, d):
    return T(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("bigint").alias("positive"), F.floor(F.aggregate(F.slice("embedding", 1, 8), F.lit(0.0), lambda a, x: a + x.cast("double")) * 1000).cast("bigint").alias("head"))


@op("fn_map", "SELECT user_id, count(DISTINCT event_type) AS kinds, count(*) FILTER (event_type = 'click') AS clicks FROM events GROUP BY 1")
def _(s, d):
    per = T(s, d, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return per.select("user_id", F.size(F.map_keys("m")).cast("bigint").alias("kinds"), F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).alias("clicks"))


@op("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def _(s, d):
    return T(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k"))


_PRICE = f"SELECT p_partkey AS key, {C.format('p_retailprice')} AS grade FROM part"


def _price(s, d):
    return from_expr(T(s, d, "part"), "p_partkey", C.format("p_retailprice"))


@op("global_rank", f"SELECT key, grade, row_number() OVER (ORDER BY grade DESC, key) AS rank FROM ({_PRICE})")
def _(s, d):
    return with_rank(_price(s, d))


@op("prefix", f"SELECT key, grade FROM ({_PRICE}) WHERE grade >= 95000")
def _(s, d):
    path = f"{shared_folder(s)}/banded-{abs(hash((d, 'price')))}"
    write_banded(_price(s, d), path, 8)
    return read_banded(s, path, 95000)


@op("lookup", f"SELECT key, grade AS g0 FROM ({_PRICE}) WHERE key IN (SELECT p_partkey FROM part WHERE p_size = 7)")
def _(s, d):
    keys = T(s, d, "part").where("p_size = 7").select(F.col("p_partkey").alias("key"))
    return bulk.lookup([_price(s, d)], keys, keys.count())


_CUT = (700000, 400000)
_TWO = f"SELECT coalesce(a.key, b.key) AS key, a.grade AS g0, b.grade AS g1 FROM (SELECT * FROM ({G.list_sql('part', 1)}) WHERE grade >= {_CUT[0]}) a FULL JOIN (SELECT * FROM ({G.list_sql('part', 3)}) WHERE grade >= {_CUT[1]}) b ON a.key = b.key"


@op("bounds_at_depth", f"SELECT key, CASE WHEN g0 IS NULL THEN 0 ELSE 1 END + CASE WHEN g1 IS NULL THEN 0 ELSE 2 END AS seen, coalesce(g0, 0) + coalesce(g1, 0) AS worst, coalesce(g0, {_CUT[0]}) + coalesce(g1, {_CUT[1]}) AS best FROM ({_TWO})")
def _(s, d):
    x = [G.ranked(s, d, "part", i) for i in (1, 3)]
    return bulk.bounds(x, _CUT).select("key", F.col("seen").cast("bigint").alias("seen"), "worst", "best")


@op("reportable_at_depth", f"WITH st AS (SELECT key, coalesce(g0, 0) + coalesce(g1, 0) AS worst, coalesce(g0, {_CUT[0]}) + coalesce(g1, {_CUT[1]}) AS best FROM ({_TWO})), o AS (SELECT *, row_number() OVER w AS pos, greatest(coalesce(max(best) OVER (ORDER BY worst DESC, best DESC, key ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING), {sum(_CUT)}), {sum(_CUT)}) AS later FROM st WINDOW w AS (ORDER BY worst DESC, best DESC, key)) SELECT pos, key, worst, best FROM (SELECT *, min(CASE WHEN worst >= later THEN 1 ELSE 0 END) OVER (ORDER BY pos) AS good FROM o) WHERE good = 1 AND pos <= 20")
def _(s, d):
    x = [G.ranked(s, d, "part", i) for i in (1, 3)]
    return bulk.reportable(bulk.bounds(x, _CUT), sum(_CUT), 20).withColumn("pos", F.col("pos").cast("bigint"))


@op("grade_histogram", f"SELECT grade // 500 AS bucket, count(*) AS n FROM ({_PRICE}) GROUP BY 1")
def _(s, d):
    return _price(s, d).groupBy(F.expr("grade div 500").alias("bucket")).agg(F.count(F.lit(1)).alias("n"))


@op("list_correlation", f"SELECT CAST(round(corr(a.grade, b.grade) * 1000) AS BIGINT) AS r FROM ({G.list_sql('part', 1)}) a JOIN ({G.list_sql('part', 2)}) b ON a.key = b.key")
def _(s, d):
    a, b = G.ranked(s, d, "part", 1), G.ranked(s, d, "part", 2)
    return a.join(b.select("key", F.col("grade").alias("other")), "key").agg(F.round(F.corr("grade", "other") * 1000).cast("bigint").alias("r"))


@op("udf_combine", f"SELECT key, CAST(floor(sqrt(CAST(grade AS DOUBLE)) * 100) AS BIGINT) AS score FROM ({_PRICE})")
def _(s, d):
    return _price(s, d).select("key", root_grade("grade").alias("score"))


@op("udaf_kth", "SELECT o_custkey, (list_sort(list(CAST(round(o_totalprice * 100) AS BIGINT)), 'DESC'))[least(3, count(*))] AS third FROM orders GROUP BY 1")
def _(s, d):
    ranked = F.sort_array(F.collect_list(cents("o_totalprice")), False)
    return T(s, d, "orders").groupBy("o_custkey").agg(ranked.alias("all")).select("o_custkey", F.element_at("all", F.least(F.lit(3), F.size("all"))).alias("third"))


@op("udaf_grouped", SQL["op_udaf_kth"])
def _(s, d):
    """The same by a grouped vectorised function, for comparison; the built-in form is preferred."""
    return T(s, d, "orders").select("o_custkey", cents("o_totalprice").alias("c")).groupBy("o_custkey").agg(kth_largest("c").alias("third"))
