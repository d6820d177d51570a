"""Operators, strategies, plan shapes, fixpoints, metrics, streaming, sources."""

import pandas as pd
import pytest
from pyspark.sql import functions as F

from nestbag.metrics import improvement, plan_stats, q_error, timed
from nestbag.operators import baselines as B
from nestbag.operators import physical as P
from nestbag.operators.aggregates import register_monoid
from nestbag.operators.fixpoint import fixpoint
from nestbag.workloads import graphs as G


def rows(df):
    return sorted(map(repr, (tuple(r) for r in df.collect())))


@pytest.fixture(scope="module")
def sides(spark):
    x = spark.createDataFrame([(1, "a"), (1, "b"), (2, "c"), (3, "d"), (None, "e"), (None, "e")], "k long, n string")
    y = spark.createDataFrame([(1, 10.0), (1, 20.0), (2, None), (4, 5.0), (None, 7.0)], "j long, v double")
    return x, y


def aggs_():
    return {"n": ("count", F.col("v")), "total": ("sum", F.col("v")), "mean": ("avg", F.col("v")), "low": ("min", F.col("v")), "any": ("some", F.col("v") > 15), "every": ("all", F.col("v") > 15)}
WANT = [("a", 2, 30.0, 15.0, 10.0, True, False), ("b", 2, 30.0, 15.0, 10.0, True, False), ("c", 0, 0.0, None, None, False, False), ("d", 0, 0.0, None, None, False, True), ("e", 0, 0.0, None, None, False, True), ("e", 0, 0.0, None, None, False, True)]


@pytest.mark.parametrize("strategy", ["tagged", "preagg", "replicated", "auto"])
def test_nesting_join_strategies_agree(sides, strategy):
    x, y = sides
    got = P.cogroup_join(x.withColumnRenamed("n", "name"), y, "k", "j", P.Reducer(aggs=aggs_()), strategy=strategy)
    assert rows(got.select("name", "n", "total", "mean", "low", "any", "every")) == sorted(map(repr, WANT))


@pytest.mark.parametrize("strategy", ["tagged", "stream", "replicated"])
def test_nested_bags_keep_rows_without_partners(sides, strategy):
    x, y = sides
    got = P.cogroup_join(x, y, "k", "j", P.Reducer(bag=("vs", ["v"])), strategy=strategy)
    sizes = got.select("n", F.size("vs").alias("s"))
    assert rows(sizes) == sorted(map(repr, [("a", 2), ("b", 2), ("c", 1), ("d", 0), ("e", 0), ("e", 0)]))
    inner = P.cogroup_join(x, y, "k", "j", P.Reducer(bag=("vs", ["v"]), keep_empty=False), strategy=strategy)
    assert rows(inner.select("n")) == rows(x.where("k in (1, 2)").select("n"))


def test_opaque_reducers_and_products(sides):
    x, y = sides

    def pairs(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"n": a["n"], "m": len(b)})

    got = P.cogroup_join(x.where("k is not null"), y, "k", "j", P.Reducer(python=(pairs, "n string, m long")))
    assert rows(got) == sorted(map(repr, [("a", 2), ("b", 2), ("c", 1), ("d", 0)]))
    assert P.cogroup_join(x, y, "k", "j", P.Reducer(product=True)).count() == 5
    assert P.replicated_join(x, y, "k", "j", P.Reducer(product=True)).count() == 5
    with pytest.raises(ValueError):
        P.replicated_join(x, y, "k", "j", P.Reducer(product=True), max_broadcast=0)
    with pytest.raises(ValueError):
        P.block_cross(x, y, max_pairs=3)


def test_empty_sides(spark, sides):
    x, y = sides
    for a, b, n in ((x.limit(0), y, 0), (x, y.limit(0), 6), (x.limit(0), y.limit(0), 0)):
        for s in ("tagged", "preagg"):
            assert P.cogroup_join(a, b, "k", "j", P.Reducer(aggs={"n_": ("count", F.col("v"))}), strategy=s).count() == n


def test_combined_reduce_and_its_baseline_agree(spark, sf):
    li = spark.read.parquet(f"{sf}/lineitem.parquet")
    aggs = {"n": ("count", F.col("l_tax")), "mean": ("avg", F.col("l_tax")), "top": ("max", F.col("l_tax"))}
    r = lambda df: rows(df.select("l_suppkey", "n", F.round("mean", 9), "top"))
    a = r(P.keyed_reduce_combined(li, "l_suppkey", aggs))
    assert a == r(P.keyed_reduce_combined(li, "l_suppkey", aggs, salt=7)) == r(P.keyed_reduce(li, ["l_suppkey"], aggs=aggs)) == r(B.reduce_without_combiner(li, ["l_suppkey"], aggs))


def test_user_monoids(spark):
    register_monoid("sumsq", lambda: F.lit(0.0), lambda x: x * x, F.sum, lambda x: F.sqrt(x))
    df = spark.createDataFrame([(1, 3.0), (1, 4.0), (2, 5.0)], "k long, v double")
    assert rows(P.keyed_reduce_combined(df, "k", {"norm": ("sumsq", F.col("v"))}, salt=3)) == ["(1, 5.0)", "(2, 5.0)"]


def test_exchanges_of_the_plans(spark, sf):
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        c = spark.read.parquet(f"{sf}/customer.parquet").select("c_custkey", "c_name")
        o = spark.read.parquet(f"{sf}/orders.parquet").select("o_custkey", "o_totalprice")
        r = P.Reducer(aggs={"mean": ("avg", F.col("o_totalprice"))})
        tagged = plan_stats(P.cogroup_join(c, o, "c_custkey", "o_custkey", r, strategy="tagged"))
        assert tagged.exchanges == 1 and tagged.scans == 2 and tagged.mr_jobs == 1
        assert plan_stats(P.cogroup_join(c, o, "c_custkey", "o_custkey", r, strategy="preagg")).exchanges == 2
        rep = plan_stats(P.cogroup_join(c, o, "c_custkey", "o_custkey", r, strategy="replicated"))
        assert rep.broadcasts == 1 and rep.exchanges == 1
        assert plan_stats(P.flat_map(c, ["c_name"], where=F.col("c_custkey") > 3)).exchanges == 0
        g = G.build_graph(G.next_part_edges(spark, sf)).withColumn("rank", F.lit(1.0))
        state = spark.createDataFrame(g.limit(50).collect(), g.schema)
        share = F.col("rank") / F.size("adjacent")
        one = P.self_join_reduce(state, ("id", "adjacent", "rank"), "id", F.col("adjacent"), share, {"gain": ("sum", share)})
        s = plan_stats(one)
        assert s.exchanges == 1 and s.scans == 1
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_theta_joins_equal_brute_force(spark):
    x = spark.createDataFrame([(i, (i * 37 % 100) / 7) for i in range(60)], "a long, p double")
    y = spark.createDataFrame([(i, (i * 53 % 90) / 5.0, (i * 53 % 90) / 5.0 + i % 4) for i in range(40)], "b long, lo double, hi double")
    got = P.range_join(x, y, "p", "lo", "hi", 2.5).select("a", "b")
    want = x.crossJoin(y).where("p between lo and hi").select("a", "b")
    assert rows(got) == rows(want) and got.count() > 20
    z = x.select(F.col("a").alias("c"), (F.col("p") + 0.3).alias("q"))
    assert rows(P.band_join(x, z, "p", "q", 0.5).select("a", "c")) == rows(x.crossJoin(z).where("abs(p - q) <= 0.5").select("a", "c"))


# --- fixpoints ---------------------------------------------------------------------


def test_fixpoint_rules(spark):
    one = spark.createDataFrame([(1,), (7,)], "v long")
    r = fixpoint(one, lambda s: s.select("v", F.lit(False).alias("_changed")))
    assert r.iterations == 1 and r.flag_history == [0] and r.converged and r.df.columns == ["v"]
    r = fixpoint(one, lambda s: s.select((F.col("v") + 1).alias("v"), F.lit(True).alias("_changed")), limit=3)
    assert r.iterations == 3 and not r.converged and rows(r.df) == ["(10,)", "(4,)"]
    r = fixpoint(one, lambda s: s.where("v > 100").withColumn("_changed", F.lit(True)))
    assert r.iterations == 1 and r.df.count() == 0
    r = fixpoint(one, lambda s: s.select(F.least(F.col("v") * 2, F.lit(50)).alias("v"), (F.col("v") * 2 < 50).alias("_changed")))
    assert r.flag_history[-1] == 0 and rows(r.df) == ["(50,)", "(50,)"]


@pytest.mark.parametrize("edges, teleport, steps", [("next_part_edges", 0.25, 3), ("next_part_edges", 0.15, 2), ("part_supplier_edges", 0.25, 16), ("next_user_edges", 0.25, 2), ("page_edges", 0.25, 15)])
def test_pagerank_step_counts(spark, sf, edges, teleport, steps):
    r = G.pagerank(G.build_graph(getattr(G, edges)(spark, sf)), teleport=teleport, plan="fused")
    assert r.iterations == steps and r.converged


def test_pagerank_plans_agree_and_rank_is_kept(spark, sf):
    g = G.build_graph(G.next_part_edges(spark, sf))
    out = {p: {r["id"]: r["rank"] for r in G.pagerank(g, teleport=0.15, plan=p).df.collect()} for p in ("unfused", "fused", "copartitioned")}
    for p in ("fused", "copartitioned"):
        assert out[p].keys() == out["unfused"].keys() and all(abs(out[p][k] - v) < 1e-12 for k, v in out["unfused"].items())
    assert abs(sum(out["fused"].values()) - 1) < 1e-9
    one_way = G.build_graph(G.page_edges(spark, sf, both=False))
    assert G.pagerank(one_way, plan="fused").df.count() == 0
    assert G.pagerank(one_way, plan="unfused", keep_sources=True).df.count() == one_way.count() == G.pagerank(one_way, plan="copartitioned", keep_sources=True).df.count()


def test_closure_and_kmeans(spark):
    e = spark.createDataFrame([(1, 2), (2, 3), (3, 1), (3, 4), (9, 9)], "src long, dst long")
    assert rows(G.transitive_closure(e, start=1).df) == ["(1,)", "(2,)", "(3,)", "(4,)"]
    assert G.transitive_closure(e).df.count() == 13
    assert G.transitive_closure(e, start=1, limit=1).df.count() == 2
    p = spark.createDataFrame([(float(x), 0.0) for x in (0, 1, 2, 10, 11, 12)], "X double, Y double")
    c = spark.createDataFrame([(0, 0.0, 0.0), (1, 1.0, 0.0), (2, 500.0, 0.0)], "cid long, X double, Y double")
    got = {r["cid"]: r["X"] for r in G.kmeans(p, c, ["X", "Y"]).df.collect()}
    assert got == {0: 1.0, 1: 11.0}


def test_rmat_is_repeatable_and_skewed(spark):
    a, b = G.rmat(spark, 8), G.rmat(spark, 8)
    assert rows(a) == rows(b) and a.count() <= 2560
    top = a.groupBy("src").count().agg(F.max("count")).first()[0]
    assert top > 5 * a.count() / 256
    with pytest.raises(ValueError):
        G.rmat(spark, 4, d=0.5)


def test_plan_choice_and_measures(spark):
    assert G.choose_fixpoint_plan(blocks=4, cores=6) == "fused" and G.choose_fixpoint_plan(blocks=4, cores=5) == "copartitioned"
    i = improvement(2.0, 5.0)
    assert (i.difference, i.of_slow, i.of_fast) == (3.0, 0.6, 1.5)
    assert q_error(10, 100) == q_error(100, 10) == 10 and q_error(0, 0) == 1
    assert timed(lambda: spark.range(10), runs=1, warm=0).seconds > 0


# --- streaming, sources, functions ----------------------------------------------------


def test_streams_equal_batches(spark, sf, tmp_path):
    from nestbag import streaming as S

    ev = spark.read.parquet(f"{sf}/events.parquet")
    ev.write.parquet(str(tmp_path / "events"))
    stream = S.stream_source(spark, str(tmp_path / "events"))
    aggs = {"n": ("count", F.col("event_id")), "top": ("max", F.col("value"))}
    got = S.run_available(S.keyed_reduce_stream(stream, ["event_type"], aggs), "t_windows").select("event_type", "window.start", "n", "top")
    want = S.keyed_reduce_stream(ev, ["event_type"], aggs).select("event_type", "window.start", "n", "top")
    assert rows(got) == rows(want)
    users = spark.createDataFrame([(0, "x"), (1, "y"), (1, "z")], "uid long, tag string")
    nested = S.run_available(S.enrich(stream, users, "user_id", "uid", bag="tags").select("event_id", F.size("tags").alias("n")), "t_enrich", "append")
    assert rows(nested) == rows(S.enrich(ev, users, "user_id", "uid", bag="tags").select("event_id", F.size("tags").alias("n"))) and nested.count() == ev.count()
    assert S.run_available(S.dedup(stream.unionByName(stream)), "t_dedup", "append").count() == ev.select("event_id").distinct().count()
    pairs = S.run_available(S.interval_join(stream.where("event_type = 'click'"), stream.where("event_type = 'view'"), "user_id"), "t_pairs", "append")
    a, b = ev.where("event_type = 'click'").alias("a"), ev.where("event_type = 'view'").alias("b")
    want = a.join(b, F.expr("a.user_id = b.user_id and b.ts >= a.ts and b.ts <= a.ts + interval 10 minutes")).count()
    assert pairs.count() == want


def test_stateful_reduce(spark, sf, tmp_path):
    from nestbag import streaming as S

    ev = spark.read.parquet(f"{sf}/events.parquet")
    ev.write.parquet(str(tmp_path / "e"))

    def count(key, frames, state):
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"event_type": [key[0]], "n": [n]})

    got = S.run_available(S.stateful_reduce(S.stream_source(spark, str(tmp_path / "e")), ["event_type"], count, "event_type string, n long", "n long"), "t_state", "update")
    assert rows(got) == rows(ev.groupBy("event_type").count())


def test_user_parsers_and_malformed_lines(spark, tmp_path):
    from nestbag.sources.readers import register_parser, source

    def blocks(lines):
        name = None
        for line in lines:
            if line.startswith("#"):
                name = line[1:].strip()
            elif line.strip():
                yield name, int(line)

    (tmp_path / "d").mkdir()
    (tmp_path / "d" / "a.txt").write_text("#one\n1\n2\n#two\n3\n")
    (tmp_path / "d" / "b.txt").write_text("#three\n4\n")
    register_parser("blocks", blocks, "name string, n long")
    assert rows(source(spark, "blocks", str(tmp_path / "d"))) == sorted(map(repr, [("one", 1), ("one", 2), ("two", 3), ("three", 4)]))
    (tmp_path / "bad.csv").write_text("1|2.5\nx|y\n3|4.0\n")
    got = source(spark, "line", str(tmp_path / "bad.csv"), delimiter="|", schema="a long, b double")
    assert rows(got) == sorted(map(repr, [(1, 2.5), (None, None), (3, 4.0)]))


def test_functions(spark):
    from nestbag.functions import array_distance, canonical_bag, canonical_map, distance, register_sql_function

    df = spark.createDataFrame([([3.0, 4.0], [0.0, 0.0], {"b": 1, "a": 2})], "x array<double>, y array<double>, m map<string,int>")
    r = df.select(array_distance("x", "y"), distance([F.lit(0.0), F.lit(0.0)], [F.lit(3.0), F.lit(4.0)]), canonical_bag(F.array(F.lit(2), F.lit(1))), canonical_map(F.col("m"))).first()
    assert r[0] == r[1] == 5.0 and r[2] == [1, 2] and [tuple(e) for e in r[3]] == [("a", 2), ("b", 1)]
    register_sql_function(spark, "twice", "x DOUBLE", "DOUBLE", "x * 2")
    assert spark.sql("select twice(4.0)").first()[0] == 8.0


def test_loops_leave_one_state_behind(spark):
    import os

    from nestbag.storage import shared_root

    at = shared_root(spark).removeprefix("file:").replace("//", "/") + "/nestbag"
    before = set(os.listdir(at)) if os.path.isdir(at) else set()
    one = spark.createDataFrame([(1,)], "v long")
    r = fixpoint(one, lambda s: s.select((F.col("v") + 1).alias("v"), (F.col("v") < 5).alias("_changed")))
    assert r.iterations == 5 and rows(r.df) == ["(6,)"]
    assert len(set(os.listdir(at)) - before) == 1
