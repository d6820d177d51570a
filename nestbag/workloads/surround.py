"""Surrounding operators that a user needs, each a registered query with its SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from nestbag.sources.readers import parse_links, sink, source
from nestbag.storage import shared_root
from nestbag.workloads.registry import query, t

# --- filters, projections -------------------------------------------------------


@query("x_filter_predicates", "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE 'F%' AND l_discount IS NOT NULL AND NOT l_tax > 0.06")
def _(s, d):
    li = t(s, d, "lineitem")
    return li.where(F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R") & F.col("l_linestatus").like("F%") & F.col("l_discount").isNotNull() & ~(F.col("l_tax") > 0.06)).select("l_orderkey", "l_linenumber", "l_quantity")


@query("x_conditional", "SELECT o_orderkey, CASE WHEN o_totalprice > 300000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS band FROM orders")
def _(s, d):
    p = F.col("o_totalprice")
    return t(s, d, "orders").select("o_orderkey", F.when(p > 300000, "high").when(p > 100000, "mid").otherwise("low").alias("band"))


# --- joins ------------------------------------------------------------------------


@query("x_left_join", "SELECT c_custkey, o_orderkey FROM customer LEFT JOIN orders ON o_custkey = c_custkey AND o_totalprice > 450000")
def _(s, d):
    o = t(s, d, "orders").where("o_totalprice > 450000").select("o_custkey", "o_orderkey")
    return t(s, d, "customer").select("c_custkey").join(o, F.col("o_custkey") == F.col("c_custkey"), "left").select("c_custkey", "o_orderkey")


@query("x_full_join", "SELECT s_suppkey, p_partkey FROM supplier FULL JOIN (SELECT * FROM part WHERE p_partkey % 7 = 0) ON p_partkey = s_suppkey")
def _(s, d):
    p = t(s, d, "part").where("p_partkey % 7 = 0").select("p_partkey")
    return t(s, d, "supplier").select("s_suppkey").join(p, F.col("p_partkey") == F.col("s_suppkey"), "full")


@query("x_right_join", "SELECT o_orderkey, c_custkey FROM (SELECT * FROM orders WHERE o_orderstatus = 'P') RIGHT JOIN customer ON o_custkey = c_custkey")
def _(s, d):
    o = t(s, d, "orders").where("o_orderstatus = 'P'").select("o_custkey", "o_orderkey")
    return o.join(t(s, d, "customer").select("c_custkey"), F.col("o_custkey") == F.col("c_custkey"), "right").select("o_orderkey", "c_custkey")


@query("x_semi_join", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)")
def _(s, d):
    o = t(s, d, "orders").where("o_totalprice > 400000").select("o_custkey")
    return t(s, d, "customer").select("c_custkey").join(o, F.col("o_custkey") == F.col("c_custkey"), "left_semi")


@query("x_anti_join", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)")
def _(s, d):
    o = t(s, d, "orders").where("o_totalprice > 400000").select("o_custkey")
    return t(s, d, "customer").select("c_custkey").join(o, F.col("o_custkey") == F.col("c_custkey"), "left_anti")


@query("x_shuffled_hash_join", "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON c_custkey = o_custkey")
def _(s, d):
    c = t(s, d, "customer").select("c_custkey", "c_mktsegment").hint("shuffle_hash")
    return t(s, d, "orders").select("o_orderkey", "o_custkey").join(c, F.col("c_custkey") == F.col("o_custkey")).select("o_orderkey", "c_mktsegment")


@query("x_self_join", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey")
def _(s, d):
    x = t(s, d, "supplier").select("s_suppkey", "s_nationkey")
    y = x.select(F.col("s_suppkey").alias("b"), F.col("s_nationkey").alias("n"))
    return x.join(y, (F.col("n") == F.col("s_nationkey")) & (F.col("s_suppkey") < F.col("b"))).select(F.col("s_suppkey").alias("a"), "b")


@query("x_lateral_outer", "SELECT c_custkey, o FROM (SELECT c_custkey, list(o_orderkey) FILTER (o_orderkey IS NOT NULL) AS os FROM customer LEFT JOIN (SELECT * FROM orders WHERE o_totalprice > 480000) ON o_custkey = c_custkey GROUP BY c_custkey) LEFT JOIN LATERAL (SELECT unnest(os) AS o) ON true")
def _(s, d):
    o = t(s, d, "orders").where("o_totalprice > 480000").groupBy("o_custkey").agg(F.collect_list("o_orderkey").alias("os"))
    n = t(s, d, "customer").select("c_custkey").join(o, F.col("o_custkey") == F.col("c_custkey"), "left")
    return n.select("c_custkey", F.explode_outer("os").alias("o"))


@query("x_asof_join", "SELECT a.event_id AS event_id, b.event_id AS last_purchase FROM (SELECT * FROM events WHERE event_type = 'click') a ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') b ON a.user_id = b.user_id AND a.ts >= b.ts")
def _(s, d):
    """The latest purchase of the same user at or before each click: one union, one window by user."""
    e = t(s, d, "events").where("event_type IN ('click', 'purchase')").select("event_id", "user_id", "ts", "event_type")
    purchase = F.col("event_type") == "purchase"
    w = W.partitionBy("user_id").orderBy("ts", F.when(purchase, 0).otherwise(1)).rowsBetween(W.unboundedPreceding, W.currentRow)
    return e.withColumn("last_purchase", F.last(F.when(purchase, F.col("event_id")), ignorenulls=True).over(w)).where(~purchase).select("event_id", "last_purchase")


# --- aggregates ---------------------------------------------------------------------


@query("x_global_aggregate", "SELECT count(*)::BIGINT AS n, min(o_totalprice) AS low, max(o_totalprice) AS high, count(DISTINCT o_custkey)::BIGINT AS customers FROM orders")
def _(s, d):
    return t(s, d, "orders").agg(F.count("*").alias("n"), F.min("o_totalprice").alias("low"), F.max("o_totalprice").alias("high"), F.count_distinct("o_custkey").alias("customers"))


@query("x_statistics", "SELECT l_returnflag, round(stddev_samp(l_quantity), 6) AS sd, round(var_pop(l_quantity), 6) AS vp, round(corr(l_quantity, l_extendedprice), 6) AS r, median(l_quantity) AS med FROM lineitem GROUP BY l_returnflag")
def _(s, d):
    return t(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.var_pop("l_quantity"), 6).alias("vp"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.median("l_quantity").alias("med"))


@query("x_filtered_aggregate", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F')::BIGINT AS done, count(*) FILTER (o_totalprice > 250000)::BIGINT AS big FROM orders GROUP BY o_orderpriority")
def _(s, d):
    return t(s, d, "orders").groupBy("o_orderpriority").agg(F.count_if(F.col("o_orderstatus") == "F").alias("done"), F.count_if(F.col("o_totalprice") > 250000).alias("big"))


@query("x_min_by_max_by", "SELECT o_custkey, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS cheapest, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS dearest FROM orders GROUP BY o_custkey")
def _(s, d):
    k = F.struct("o_totalprice", "o_orderkey")
    return t(s, d, "orders").groupBy("o_custkey").agg(F.min_by("o_orderkey", k).alias("cheapest"), F.max_by("o_orderkey", k).alias("dearest"))


@query("x_rollup", "SELECT l_returnflag, l_linestatus, count(*)::BIGINT AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def _(s, d):
    return t(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("x_cube", "SELECT o_orderstatus, o_orderpriority, count(*)::BIGINT AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def _(s, d):
    return t(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@query("x_pivot", "SELECT user_id, count(*) FILTER (event_type = 'click')::BIGINT AS click, count(*) FILTER (event_type = 'view')::BIGINT AS view FROM events GROUP BY user_id")
def _(s, d):
    return t(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).select("user_id", F.coalesce("click", F.lit(0)).alias("click"), F.coalesce("view", F.lit(0)).alias("view"))


# --- windows, sorts, sets -------------------------------------------------------------


@query("x_window_ranks", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr, ntile(3) OVER w AS nt FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)")
def _(s, d):
    w, p = W.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey"), W.partitionBy("o_custkey").orderBy("o_orderpriority")
    return t(s, d, "orders").select("o_orderkey", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(p).cast("long").alias("rk"), F.dense_rank().over(p).cast("long").alias("dr"), F.ntile(3).over(w).cast("long").alias("nt"))


@query("x_window_frames", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW)::BIGINT AS near, max(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS top FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _(s, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return t(s, d, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"), F.count("*").over(w.rowsBetween(-3, 0)).alias("near"), F.max("value").over(w.rowsBetween(W.unboundedPreceding, 0)).alias("top"))


@query("x_top_k_per_group", "SELECT l_suppkey, l_orderkey, l_linenumber, l_extendedprice FROM (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber, l_partkey) AS rn FROM lineitem) WHERE rn <= 3")
def _(s, d):
    w = W.partitionBy("l_suppkey").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber", "l_partkey")
    return t(s, d, "lineitem").withColumn("rn", F.row_number().over(w)).where("rn <= 3").select("l_suppkey", "l_orderkey", "l_linenumber", "l_extendedprice")


@query("x_order_limit_offset", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25 OFFSET 10")
def _(s, d):
    return t(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(10).limit(25)


@query("x_set_operations", "(SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier) UNION ALL (SELECT n_nationkey FROM nation EXCEPT SELECT s_nationkey FROM supplier)")
def _(s, d):
    c, p, n = t(s, d, "customer").select(F.col("c_nationkey").alias("k")), t(s, d, "supplier").select(F.col("s_nationkey").alias("k")), t(s, d, "nation").select(F.col("n_nationkey").alias("k"))
    return c.intersect(p).unionAll(n.subtract(p))


@query("x_bag_intersection", "SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier")
def _(s, d):
    return t(s, d, "customer").select(F.col("c_nationkey").alias("k")).intersectAll(t(s, d, "supplier").select(F.col("s_nationkey").alias("k")))


# --- functions ------------------------------------------------------------------------


@query("x_string_functions", "SELECT c_custkey, upper(c_mktsegment) AS u, length(c_name)::BIGINT AS n, substr(c_name, 1, 4) AS head, regexp_extract(c_name, '([0-9]+)', 1) AS digits FROM customer")
def _(s, d):
    return t(s, d, "customer").select("c_custkey", F.upper("c_mktsegment").alias("u"), F.length("c_name").cast("long").alias("n"), F.substring("c_name", 1, 4).alias("head"), F.regexp_extract("c_name", "([0-9]+)", 1).alias("digits"))


@query("x_date_functions", "SELECT o_orderkey, year(o_orderdate)::BIGINT AS y, month(o_orderdate)::BIGINT AS m, date_trunc('month', o_orderdate)::DATE AS first FROM orders")
def _(s, d):
    return t(s, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.trunc("o_orderdate", "month").alias("first"))


@query("x_array_functions", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x)), 5) AS norm, len(list_filter(embedding, lambda x: x > 0))::BIGINT AS up, embedding[1]::DOUBLE AS head FROM embeddings")
def _(s, d):
    e = t(s, d, "embeddings")
    norm = F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x), F.lit(0.0), lambda a, x: a + x)
    return e.select("vec_id", F.round(norm, 5).alias("norm"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("up"), F.get("embedding", F.lit(0)).cast("double").alias("head"))


@query("x_json_map", "SELECT k::BIGINT AS k, count(*)::BIGINT AS n FROM (SELECT json_extract(props, '$.k') AS k FROM events) GROUP BY k")
def _(s, d):
    m = t(s, d, "events").select(F.from_json("props", "map<string,bigint>").alias("m"))
    return m.groupBy(F.col("m")["k"].alias("k")).agg(F.count("*").alias("n"))


# --- sources and sinks: exported, read back ---------------------------------------------

_ROUND_TRIP = "SELECT o_orderkey, o_custkey, o_totalprice FROM orders"


def _exported(s, d, fmt, **options):
    at = f"{shared_root(s)}/nestbag/export-{fmt}-{uuid.uuid4().hex}"
    sink(t(s, d, "orders").select("o_orderkey", "o_custkey", "o_totalprice"), fmt, at, **options)
    return at


ORDER_SCHEMA = "o_orderkey long, o_custkey long, o_totalprice double"


@query("w22_delimited_lines", _ROUND_TRIP)
def _(s, d):
    return source(s, "line", _exported(s, d, "csv", sep="|"), delimiter="|", schema=ORDER_SCHEMA)


@query("w22_json_lines", _ROUND_TRIP)
def _(s, d):
    return source(s, "json", _exported(s, d, "json"), schema=ORDER_SCHEMA)


@query("w22_xml_fragments", _ROUND_TRIP)
def _(s, d):
    return source(s, "xml", _exported(s, d, "xml", rowTag="order", rootTag="orders"), row_tag="order", schema=ORDER_SCHEMA)


@query("w22_html_links", "SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1))::BIGINT AS n FROM pages")
def _(s, d):
    return parse_links(t(s, d, "pages")).select("page_id", "title", F.size("links").cast("long").alias("n"))


# --- user code --------------------------------------------------------------------------


@query("b5_separate_flat_maps", "SELECT o_orderkey, o_totalprice * 2 AS twice FROM orders WHERE o_totalprice > 200000 AND o_orderkey % 2 = 0")
def _(s, d):
    """Three flat maps that are not fused: each result is stored before the next reads it."""
    from nestbag.operators.baselines import separate_flat_maps

    steps = [lambda x: x.where("o_totalprice > 200000"), lambda x: x.where("o_orderkey % 2 = 0"), lambda x: x.select("o_orderkey", (F.col("o_totalprice") * 2).alias("twice"))]
    return separate_flat_maps(t(s, d, "orders").select("o_orderkey", "o_totalprice"), steps)


@query("x_user_monoid", "SELECT l_suppkey, round(sqrt(sum(l_quantity * l_quantity)), 6) AS norm FROM lineitem GROUP BY l_suppkey")
def _(s, d):
    """A user aggregate with zero, unit, merge and finish, combined before the shuffle."""
    from nestbag.operators.aggregates import register_monoid
    from nestbag.operators.physical import keyed_reduce_combined

    register_monoid("norm", lambda: F.lit(0.0), lambda x: x * x, F.sum, F.sqrt)
    return keyed_reduce_combined(t(s, d, "lineitem"), "l_suppkey", {"norm": ("norm", F.col("l_quantity"))}).select("l_suppkey", F.round("norm", 6).alias("norm"))


@query("x_vectorized_function", "SELECT p_partkey, round(p_retailprice * 1.19, 4) AS gross FROM part")
def _(s, d):
    from nestbag.functions import vectorized

    gross = vectorized(lambda x: x * 1.19, "double")
    return t(s, d, "part").select("p_partkey", F.round(gross("p_retailprice"), 4).alias("gross"))


@query("x_sql_function", "SELECT p_partkey, p_size * 10 + 1 AS scaled FROM part")
def _(s, d):
    from nestbag.functions import register_sql_function

    register_sql_function(s, "nestbag_scaled", "x INT", "INT", "x * 10 + 1")
    return t(s, d, "part").select("p_partkey", F.expr("nestbag_scaled(p_size)").alias("scaled"))


@query("x_value_to_bag", "SELECT r_regionkey, unnest(range(r_regionkey)) AS i FROM region")
def _(s, d):
    from nestbag.functions import value_to_bag

    def spread(frames):
        import pandas as pd

        for f in frames:
            rows = [(k, i) for k in f["r_regionkey"] for i in range(k)]
            yield pd.DataFrame(rows, columns=["r_regionkey", "i"])

    return value_to_bag(t(s, d, "region").select("r_regionkey"), spread, "r_regionkey int, i long")


# --- streams, run over what is there ------------------------------------------------------


def _events(s, d):
    from nestbag import streaming as S

    return s.readStream.schema(S.EVENTS).option("pathGlobFilter", "events.parquet").parquet(d)


def _name(stem):
    return f"{stem}_{uuid.uuid4().hex}"


@query("x_stream_tumbling", "SELECT event_type, time_bucket(INTERVAL 1 HOUR, ts) AS start, count(*)::BIGINT AS n, max(value) AS top FROM events GROUP BY ALL")
def _(s, d):
    from nestbag import streaming as S

    out = S.keyed_reduce_stream(S.with_watermark(_events(s, d)), ["event_type"], {"n": ("count", F.col("event_id")), "top": ("max", F.col("value"))})
    return S.run_available(out, _name("tumbling")).select("event_type", F.col("window.start").alias("start"), "n", "top")


@query("x_stream_dedup", "SELECT DISTINCT event_id FROM events")
def _(s, d):
    from nestbag import streaming as S

    e = _events(s, d)
    return S.run_available(S.dedup(e.unionByName(e)).select("event_id"), _name("dedup"), "append")


@query("x_stream_interval_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.event_type = 'click' AND b.event_type = 'purchase' AND a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
def _(s, d):
    from nestbag import streaming as S

    e = _events(s, d)
    out = S.interval_join(e.where("event_type = 'click'"), e.where("event_type = 'purchase'"), "user_id")
    return S.run_available(out.select(F.col("a_event_id").alias("a"), F.col("b_event_id").alias("b")), _name("pairs"), "append")


@query("x_stream_static_nesting_join", "SELECT event_id, (SELECT count(*) FROM orders WHERE o_custkey = user_id)::BIGINT AS n FROM events")
def _(s, d):
    from nestbag import streaming as S

    o = t(s, d, "orders").select("o_custkey", "o_orderkey")
    out = S.enrich(_events(s, d), o, "user_id", "o_custkey", bag="os").select("event_id", F.size("os").cast("long").alias("n"))
    return S.run_available(out, _name("nested"), "append")
