"""Further operators around the language: distributions, windows, grouping sets, lateral joins, semi-structured data, state."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from nestbag.workloads.registry import query, t
from nestbag.workloads.surround import _events


@query("x_percentiles", "SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS mid, quantile_cont(l_quantity, 0.9) AS high, round(median(l_extendedprice), 4) AS price FROM lineitem GROUP BY l_returnflag")
def _(s, d):
    return t(s, d, "lineitem").groupBy("l_returnflag").agg(F.percentile("l_quantity", 0.5).alias("mid"), F.percentile("l_quantity", 0.9).alias("high"), F.round(F.median("l_extendedprice"), 4).alias("price"))


@query("x_histogram", "SELECT (floor(l_quantity / 5) + 1)::BIGINT AS bucket, count(*)::BIGINT AS n, min(l_quantity) AS low FROM lineitem GROUP BY 1")
def _(s, d):
    li = t(s, d, "lineitem")
    return li.groupBy(F.width_bucket("l_quantity", F.lit(0.0), F.lit(55.0), F.lit(11)).alias("bucket")).agg(F.count("*").alias("n"), F.min("l_quantity").alias("low"))


@query("x_sum_distinct", "SELECT l_returnflag, sum(DISTINCT l_quantity) AS total, count(DISTINCT l_suppkey)::BIGINT AS suppliers FROM lineitem GROUP BY l_returnflag")
def _(s, d):
    return t(s, d, "lineitem").groupBy("l_returnflag").agg(F.sum_distinct("l_quantity").alias("total"), F.count_distinct("l_suppkey").alias("suppliers"))


@query("x_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*)::BIGINT AS n, (2 * grouping(o_orderstatus) + grouping(o_orderpriority))::BIGINT AS level FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def _(s, d):
    o = t(s, d, "orders").select("o_orderstatus", "o_orderpriority")
    a, b = F.col("o_orderstatus"), F.col("o_orderpriority")
    return o.groupingSets([[a], [b], []], a, b).agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level")).select("o_orderstatus", "o_orderpriority", "n", "level")


_W = "WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey)"


@query("x_window_distribution", f"SELECT s_suppkey, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd, (ntile(3) OVER w)::INT AS third, nth_value(s_suppkey, 2) OVER w AS second FROM supplier {_W}")
def _(s, d):
    w = W.partitionBy("s_nationkey").orderBy("s_acctbal", "s_suppkey")
    return t(s, d, "supplier").select("s_suppkey", F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"), F.ntile(3).over(w).alias("third"), F.nth_value("s_suppkey", 2).over(w).alias("second"))


@query("x_window_range", "SELECT event_id, n::BIGINT AS n FROM (SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts))::BIGINT RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS n FROM events)")
def _(s, d):
    w = W.partitionBy("user_id").orderBy(F.unix_timestamp("ts")).rangeBetween(-86400, 0)
    return t(s, d, "events").select("event_id", F.count("*").over(w).alias("n"))


@query("x_bag_difference", "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier")
def _(s, d):
    return t(s, d, "customer").select(F.col("c_nationkey").alias("k")).exceptAll(t(s, d, "supplier").select(F.col("s_nationkey").alias("k")))


@query("x_lateral_join", "SELECT n_name, x.n, x.best FROM nation, LATERAL (SELECT count(*)::BIGINT AS n, max(s_acctbal) AS best FROM supplier WHERE s_nationkey = n_nationkey) x")
def _(s, d):
    n, sup = t(s, d, "nation"), t(s, d, "supplier")
    inner = sup.where(F.col("s_nationkey") == F.col("n_nationkey").outer()).select(F.count("*").alias("n"), F.max("s_acctbal").alias("best"))
    return n.lateralJoin(inner, how="left").select("n_name", "n", "best")


@query("x_replicated_nested_loop", "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey < r_regionkey")
def _(s, d):
    n, r = t(s, d, "nation"), t(s, d, "region")
    return n.join(r.hint("shuffle_replicate_nl"), F.col("n_regionkey") < F.col("r_regionkey")).select("n_name", "r_name")


@query("x_edit_distance", "SELECT n_name, r_name, levenshtein(n_name, r_name)::BIGINT AS edits FROM nation JOIN region ON n_regionkey = r_regionkey")
def _(s, d):
    n, r = t(s, d, "nation"), t(s, d, "region")
    return n.join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", "r_name", F.levenshtein("n_name", "r_name").cast("long").alias("edits"))


@query("x_url_parts", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) AS path FROM pages")
def _(s, d):
    return t(s, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PATH")).alias("path"))


@query("x_try_cast", "SELECT c_custkey, TRY_CAST(c_mktsegment AS INT) AS none, TRY_CAST(right(c_name, 4) AS INT) AS number FROM customer")
def _(s, d):
    return t(s, d, "customer").select("c_custkey", F.col("c_mktsegment").try_cast("int").alias("none"), F.expr("right(c_name, 4)").try_cast("int").alias("number"))


@query("x_variant", "SELECT event_id, json_extract(props, '$.k')::BIGINT AS k, json_extract(props, '$.missing')::BIGINT AS missing FROM events")
def _(s, d):
    e = t(s, d, "events").select("event_id", F.try_parse_json("props").alias("v"))
    return e.select("event_id", F.try_variant_get("v", "$.k", "long").alias("k"), F.try_variant_get("v", "$.missing", "long").alias("missing"))


@query("x_xml_column", "SELECT s_suppkey, s_name AS name, s_nationkey::BIGINT AS nation FROM supplier")
def _(s, d):
    text = F.concat(F.lit("<s><name>"), F.col("s_name"), F.lit("</name><at nation='"), F.col("s_nationkey"), F.lit("'/></s>"))
    x = t(s, d, "supplier").select("s_suppkey", F.from_xml(text, "name string, at struct<_nation: long>").alias("x"))
    return x.select("s_suppkey", F.col("x.name").alias("name"), F.col("x.at._nation").alias("nation"))


@query("x_table_function", "SELECT r_regionkey, unnest(range(r_regionkey)) AS i FROM region")
def _(s, d):
    @F.udtf(returnType="i: bigint")
    class Count:
        def eval(self, n: int):
            for i in range(n):
                yield (i,)

    return t(s, d, "region").lateralJoin(Count(F.col("r_regionkey").outer())).select("r_regionkey", "i")


@query("x_session_windows", """SELECT user_id, min(ts) AS start, count(*)::BIGINT AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (
  SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s""")
def _(s, d):
    e = t(s, d, "events").groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("n"))
    return e.select("user_id", F.col("w.start").alias("start"), "n")


@query("x_sliding_windows", "SELECT event_type, time_bucket(INTERVAL 1 HOUR, ts) - to_hours(h::INT) AS start, count(*)::BIGINT AS n FROM events, range(2) r(h) GROUP BY ALL")
def _(s, d):
    e = t(s, d, "events").groupBy("event_type", F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    return e.select("event_type", F.col("w.start").alias("start"), "n")


@query("x_stream_state", "SELECT user_id, count(*)::BIGINT AS n, max(value) AS top FROM events GROUP BY user_id")
def _(s, d):
    """State of our own making: a count and a maximum a user, kept between batches."""
    import pandas as pd

    from nestbag import streaming as S

    def fold(key, frames, state):
        n, top = state.get if state.exists else (0, float("-inf"))
        for f in frames:
            n, top = n + len(f), max(top, float(f["value"].max()))
        state.update((n, top))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "top": [top]})

    events = _events(s, d).select("user_id", "value")
    told = S.run_available(S.stateful_reduce(events, ["user_id"], fold, "user_id long, n long, top double", "n long, top double"), mode="update")
    return told.groupBy("user_id").agg(F.max("n").alias("n"), F.max("top").alias("top"))


@query("x_stream_sessions", """SELECT user_id, min(ts) AS start, count(*)::BIGINT AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (
  SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s""")
def _(s, d):
    from nestbag import streaming as S

    events = _events(s, d).select("user_id", "ts")
    sessions = S.with_watermark(events).groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("n"))
    return S.run_available(sessions.select("user_id", F.col("w.start").alias("start"), "n"), mode="complete")
