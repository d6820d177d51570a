"""The two experiments: the nested query at five sizes under four plans, and PageRank with and without rewrites."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestbag.metrics import cores_per_block, improvement, plan_stats, timed
from nestbag.operators import baselines as B
from nestbag.operators import physical as P
from nestbag.operators.fixpoint import materialize
from nestbag.workloads import graphs as G

LOW = 150_000.0


def copies(df: DataFrame, keys: list[str], n: int) -> DataFrame:
    """The table ``n`` times, each copy with keys of its own."""
    many = df.crossJoin(F.broadcast(df.sparkSession.range(n).withColumnRenamed("id", "_copy")))
    return many.select(*((F.col(c) * n + F.col("_copy")).alias(c) if c in keys else F.col(c) for c in df.columns))


def nested_query_plans(c: DataFrame, o: DataFrame) -> dict[str, Callable[[], DataFrame]]:
    r = P.Reducer(aggs={"mean": ("avg", F.col("o_totalprice"))})
    low = lambda df: df.where(F.col("mean") < LOW).select("c_name")
    join = lambda boundary: low(B.flat_join_then_group(c, o, "c_custkey", "o_custkey", ["c_custkey", "c_name"], {"mean": ("avg", F.col("o_totalprice"))}, boundary=boundary))
    return {
        "tagged": lambda: low(P.cogroup_join(c, o, "c_custkey", "o_custkey", r, strategy="tagged")),
        "preagg": lambda: low(P.cogroup_join(c, o, "c_custkey", "o_custkey", r, strategy="preagg")),
        "jg_boundary": lambda: join(True),
        "jg_pipelined": lambda: join(False),
        "catalyst_sql": lambda: B.catalyst_sql(c.sparkSession, f"SELECT c_name FROM {{c}} x WHERE (SELECT avg(o_totalprice) FROM {{o}} WHERE o_custkey = x.c_custkey) < {LOW}", c=c, o=o),
    }


def nested_query(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = (1, 2, 3, 4, 5), runs: int = 3) -> list[dict]:
    """Seconds, exchanges and scans of every plan at every size, with both improvement ratios over join + group."""
    out = []
    for n in sizes:
        c = materialize(copies(spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", "c_name"), ["c_custkey"], n), tag="customer")
        o = materialize(copies(spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_custkey", "o_totalprice"), ["o_custkey"], n), tag="orders")
        row: dict = {"copies": n, "plans": {}}
        for name, make in nested_query_plans(c, o).items():
            s = plan_stats(make())
            row["plans"][name] = {"seconds": round(timed(make, runs=runs, warm=1).seconds, 4), "exchanges": s.exchanges, "scans": s.scans, "broadcasts": s.broadcasts}
        slow = row["plans"]["jg_boundary"]["seconds"]
        for fast in ("tagged", "preagg"):
            i = improvement(row["plans"][fast]["seconds"], slow)
            row[f"{fast}_of_jg"], row[f"{fast}_of_mrj"] = round(i.of_slow, 3), round(i.of_fast, 3)
        out.append(row)
    return out


def pagerank_plans(spark: SparkSession, edges: DataFrame, name: str, plans: tuple[str, ...] = ("unfused", "fused", "copartitioned")) -> dict:
    """Seconds of the repetition and final order only, steps and flags, for each plan; the graph is built before."""
    graph = materialize(G.build_graph(edges), tag="graph")
    blocks = graph.rdd.getNumPartitions()
    out: dict = {"graph": name, "cores_per_block": round(cores_per_block(spark, blocks), 3), "plans": {}}
    for p in plans:
        began = time.perf_counter()
        r = G.pagerank(graph, plan=p)
        G.ordered(r.df).write.format("noop").mode("overwrite").save()
        out["plans"][p] = {"seconds": round(time.perf_counter() - began, 3), "loop_seconds": round(r.seconds, 3), "iterations": r.iterations, "flags": r.flag_history}
    return out
