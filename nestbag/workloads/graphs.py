"""Graphs from the given tables and from a recursive generator, PageRank, closure, k-means."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from nestbag.operators.fixpoint import FixpointResult, fixpoint, materialize
from nestbag.operators.physical import self_join_reduce
from nestbag.storage import forget


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# --- edges ------------------------------------------------------------------


def page_links(pages: DataFrame) -> DataFrame:
    """(page_id, links): href values in page order, by regular expression (pages are not well-formed)."""
    return pages.select("page_id", F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)).alias("links"))


def page_edges(spark: SparkSession, sf_dir: str, both: bool = True) -> DataFrame:
    """page -> path as strings, and path -> page too."""
    e = page_links(table(spark, sf_dir, "pages")).select(F.concat(F.lit("p"), F.col("page_id").cast("string")).alias("src"), F.explode("links").alias("dst")).distinct()
    return e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))) if both else e


def part_supplier_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bipartite, both directions: part 2k, supplier 2k + 1."""
    e = table(spark, sf_dir, "lineitem").select((F.col("l_partkey") * 2).alias("src"), (F.col("l_suppkey") * 2 + 1).alias("dst")).distinct()
    return e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


def next_part_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Part to the next part in its order, without loops."""
    w = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    e = table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(w).alias("dst"))
    return e.where("dst IS NOT NULL AND src <> dst").distinct()


def next_user_edges(spark: SparkSession, sf_dir: str, buckets: int = 1) -> DataFrame:
    """User to the user of the next event by (ts, event_id), without loops.

    The order is global, so it is found by ranges: rows are range-partitioned by
    time, each range takes its own successors, and the last row of a range meets
    the first row of the next one through a table of one row a range.
    """
    ev = table(spark, sf_dir, "events").select("ts", "event_id", F.col("user_id").alias("src"))
    ranged = materialize(ev.repartitionByRange(max(2, int(spark.conf.get("spark.sql.shuffle.partitions"))), "ts", "event_id").withColumn("part", F.spark_partition_id()), tag="events")
    inside = W.partitionBy("part").orderBy("ts", "event_id")
    lead = ranged.withColumn("dst", F.lead("src").over(inside))
    edge = F.struct("ts", "event_id", "src")
    ends = ranged.groupBy("part").agg(F.min(edge).alias("first"), F.max(edge).alias("last"))
    seams = ends.select(F.col("last.src").alias("src"), F.lead("first.src").over(W.orderBy("part")).alias("dst"))
    pairs = lead.select("src", "dst").unionByName(seams)
    return pairs.where("dst IS NOT NULL AND src <> dst").distinct()


def rmat(spark: SparkSession, scale: int, edges_per_node: int = 10, a: float = 0.57, b: float = 0.19, c: float = 0.19, d: float = 0.05, seed: int = 42, distinct: bool = True) -> DataFrame:
    """Recursive-matrix graph: 2^scale nodes, edges drawn level by level from four quadrants, from hashes only."""
    if abs(a + b + c + d - 1) > 1e-9:
        raise ValueError("the quadrant probabilities must sum to 1")
    ids = spark.range(edges_per_node << scale)
    src, dst = F.lit(0).cast("long"), F.lit(0).cast("long")
    for level in range(scale):
        digits = F.substring(F.md5(F.concat(F.lit(f"{seed}:{level}:"), F.col("id").cast("string"))), 1, 7)  # 28 bits that any engine can recompute
        u = F.conv(digits, 16, 10).cast("long") / float(1 << 28)
        src = src * 2 + F.when(u >= a + b, 1).otherwise(0)
        dst = dst * 2 + F.when((u >= a) & (u < a + b) | (u >= a + b + c), 1).otherwise(0)
    out = ids.select(src.alias("src"), dst.alias("dst"))
    return out.distinct() if distinct else out


def build_graph(edges: DataFrame, src: str = "src", dst: str = "dst", distinct: bool = False) -> DataFrame:
    """Edge list to adjacency: (id, adjacent), nodes with outgoing edges only."""
    e = edges.select(F.col(src).alias("id"), F.col(dst).alias("to"))
    return (e.distinct() if distinct else e).groupBy("id").agg(F.collect_list("to").alias("adjacent"))


# --- PageRank ---------------------------------------------------------------


def choose_fixpoint_plan(blocks: int, cores: int, adjacency_bytes: int = 0, max_shipped: int = 8 << 30) -> str:
    """``fused`` if there are at least 1.5 cores for each data block and the structure is cheap to ship, else ``copartitioned``."""
    return "fused" if cores >= 1.5 * blocks and adjacency_bytes <= max_shipped else "copartitioned"


def _changed(new: F.Column, old: F.Column, tol: float):
    return F.abs(new - old) / old > F.lit(tol)


def pagerank(graph: DataFrame, *, damping: float = 0.85, teleport: float = 0.25, tol: float = 0.1, limit: int | None = None, plan: str = "auto", keep_sources: bool = False) -> FixpointResult:
    """Ranks of the nodes with outgoing edges, until no rank changes by more than ``tol`` of its old value.

    A step spreads rank / out-degree over the edges, sums by target, scales and
    adds ``teleport`` / size; a node without contributions disappears unless
    ``keep_sources``.  Plans: ``unfused`` (group, store, join: two jobs a step),
    ``fused`` (grouping inside the self-join, one pass, one shuffle, structure
    shipped), ``copartitioned`` (structure stays where it is, only contributions
    are shuffled), ``auto``.
    """
    spark = graph.sparkSession
    base = materialize(graph.select("id", "adjacent"), tag="graph")
    size = base.count()
    if plan == "auto":
        blocks = base.rdd.getNumPartitions()
        plan = choose_fixpoint_plan(blocks, spark.sparkContext.defaultParallelism)
    start = F.lit(1.0 / max(1, size))
    floor = F.lit(teleport / max(1, size))
    share = F.col("rank") / F.size("adjacent")
    new = floor + F.lit(damping) * F.coalesce(F.col("gain"), F.lit(0.0))

    def flagged(df: DataFrame) -> DataFrame:
        return df.select("id", new.alias("rank"), "adjacent", _changed(new, F.col("rank"), tol).alias("_changed"))

    if plan == "fused":

        def step(state: DataFrame) -> DataFrame:
            if keep_sources:
                zero = F.struct(F.col("id").alias("_to"), F.lit(0.0).alias("g"))
                seeded = state.select("*", F.array(zero).alias("_seed"))
                spread = seeded.select(F.inline(F.concat("_seed", F.transform("adjacent", lambda t: F.struct(t.alias("_to"), share.alias("g"))))))
                return flagged(state.join(spread.groupBy(F.col("_to").alias("id")).agg(F.sum("g").alias("gain")), "id"))
            return flagged(self_join_reduce(state, ("id", "adjacent", "rank"), "id", F.col("adjacent"), share, {"gain": ("sum", share)}))

        result = fixpoint(base.withColumn("rank", start), step, limit=limit)
    elif plan == "unfused":
        held: list[DataFrame] = []

        def step(state: DataFrame) -> DataFrame:
            spread = state.select(F.explode("adjacent").alias("id"), share.alias("g"))
            while held:
                forget(held.pop())
            sums = materialize(spread.groupBy("id").agg(F.sum("g").alias("gain")), tag="sums")
            held.append(sums)
            return flagged(state.join(sums, "id", "left" if keep_sources else "inner"))

        result = fixpoint(base.withColumn("rank", start), step, limit=limit)
    elif plan == "copartitioned":
        n = int(spark.conf.get("spark.sql.shuffle.partitions"))
        fixed = materialize(base.repartition(n, "id"), "checkpoint")

        def step(state: DataFrame) -> DataFrame:
            here = fixed.join(state.hint("merge"), "id")
            spread = here.select(F.explode("adjacent").alias("id"), share.alias("g"))
            sums = spread.groupBy("id").agg(F.sum("g").alias("gain")).repartition(n, "id")
            both = state.join(sums.hint("merge"), "id", "left" if keep_sources else "inner")
            return both.select("id", new.alias("rank"), _changed(new, F.col("rank"), tol).alias("_changed"))

        result = fixpoint(fixed.select("id", start.alias("rank")), step, limit=limit, how="checkpoint")
    else:
        raise ValueError(f"unknown plan {plan}")
    result.df = result.df.select("id", "rank")
    return result


def ordered(ranks: DataFrame) -> DataFrame:
    return ranks.orderBy(F.desc("rank"), "id")


# --- closure ----------------------------------------------------------------


def transitive_closure(edges: DataFrame, start=None, limit: int | None = None) -> FixpointResult:
    """Nodes reachable from ``start`` (itself included), or all reachable pairs; only new rows are extended.

    The state holds every row found with the step that found it; a step joins
    the newest with the edges and keeps what is not there yet.
    """
    e = edges.select("src", "dst").distinct()
    if start is not None:
        kind = edges.schema["src"].dataType
        seed = edges.sparkSession.range(1).select(F.lit(start).cast(kind).alias("node"), F.lit(0).alias("at"))
        key, grow = ["node"], lambda new: new.join(e, F.col("node") == F.col("src")).select(F.col("dst").alias("node"))
    else:
        seed = e.select(F.col("src").alias("a"), F.col("dst").alias("node"), F.lit(0).alias("at"))
        key, grow = ["a", "node"], lambda new: new.join(e, F.col("node") == F.col("src")).select("a", F.col("dst").alias("node"))
    turn = {"n": 0}

    def step(state: DataFrame) -> DataFrame:
        n = turn["n"]
        turn["n"] += 1
        fresh = grow(state.where(F.col("at") == n)).distinct().join(state.select(*key), key, "left_anti").select(*key, F.lit(n + 1).alias("at"))
        return state.unionByName(fresh).withColumn("_changed", F.col("at") == n + 1)

    result = fixpoint(seed, step, limit=limit)
    result.df = result.df.select(*key)
    return result


# --- k-means ----------------------------------------------------------------


def kmeans_step(points: DataFrame, centroids: DataFrame, dims: list[str]) -> DataFrame:
    """New centroids (cid, dims): points grouped by their closest centroid, averaged; empty ones vanish.

    The centroids (a bounded table, checked) travel as one broadcast array; the
    closest is the least (squared distance, cid) pair, computed per point.
    """
    if centroids.count() > 100_000:
        raise ValueError("too many centroids to replicate")
    held = centroids.agg(F.collect_list(F.struct("cid", *dims)).alias("_cs"))

    def gap(c):
        total = F.lit(0.0)
        for d in dims:
            total = total + (F.col(d) - c[d]) * (F.col(d) - c[d])
        return F.struct(total.alias("gap"), c["cid"].alias("cid"))

    near = F.array_min(F.transform("_cs", gap))["cid"]
    dealt = points.crossJoin(F.broadcast(held)).select(near.alias("cid"), *dims)
    return dealt.groupBy("cid").agg(*(F.avg(d).alias(d) for d in dims))


def kmeans(points: DataFrame, centroids: DataFrame, dims: list[str], *, tol: float = 1e-6, limit: int = 20) -> FixpointResult:
    """Steps until no centroid moves by more than ``tol``."""

    def step(state: DataFrame) -> DataFrame:
        moved = kmeans_step(points, state, dims)
        old = state.select("cid", *(F.col(d).alias(f"_{d}") for d in dims))
        far = F.lit(False)
        for d in dims:
            far = far | (F.abs(F.col(d) - F.col(f"_{d}")) > tol)
        return moved.join(old, "cid").select("cid", *dims, far.alias("_changed"))

    return fixpoint(centroids.select("cid", *dims), step, limit=limit)


def closest_step(points: DataFrame, centres: DataFrame, vector: str) -> DataFrame:
    """(cid, dim from 1, mean, n): points of any dimension grouped by their closest centre (``cid``, ``m`` array).

    The centres are bounded and checked; gaps are compared to nine decimals, ties
    go to the smaller ``cid``.
    """
    if centres.count() > 100_000:
        raise ValueError("too many centroids to replicate")
    held = centres.agg(F.collect_list(F.struct("cid", "m")).alias("_cs"))

    def gap(c):
        squares = F.zip_with(F.col(vector), c["m"], lambda x, m: (x - m) * (x - m))
        return F.struct(F.round(F.aggregate(squares, F.lit(0.0), lambda a, x: a + x), 9).alias("gap"), c["cid"].alias("cid"))

    near = F.array_min(F.transform("_cs", gap))["cid"]
    dealt = points.crossJoin(F.broadcast(held)).select(near.alias("cid"), F.posexplode(vector).alias("i", "x"))
    return dealt.groupBy("cid", (F.col("i") + 1).alias("dim")).agg(F.avg("x").alias("mean"), F.count("*").alias("n"))
