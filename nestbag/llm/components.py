"""Connected components of an edge table, by alternating star contractions.

Each round rewires every node to the smallest node it sees, first among larger
neighbours, then among smaller ones.  All state stays in tables in the shared
folder; the driver sees one count and one checksum a round, and the edges
themselves once they are few.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestbag.storage import forget, written


def spread_join(rows: DataFrame, info: DataFrame, key: str, total: int, share: int = 1000) -> DataFrame:
    """``rows`` with the one row of ``info`` that has its ``key``; ``n`` in ``info`` is the key's number of rows.

    Keys with more than 1 / ``share`` of all ``total`` rows, of which there are
    fewer than ``share``, are copied to every task, so their rows are not
    shuffled; the others meet by a shuffle in which no key is that large.
    """
    most = max(1, total // share)
    hot, rest = info.where(F.col("n") > most).drop("n"), info.where(F.col("n") <= most).drop("n")
    return rows.join(F.broadcast(hot), key).unionByName(rows.join(F.broadcast(hot.select(key)), key, "left_anti").join(rest, key))


#: Parts into which the edges of every node are dealt in the joins below, so that no hub's edges meet in one task.
SPREAD = 16


def _with_least(edges: DataFrame, least: DataFrame) -> DataFrame:
    """Edges (a, b) with the ``m`` of their ``a``; ``least`` has one row (a, m) a node."""
    dealt = edges.withColumn("part", F.pmod(F.xxhash64("b"), F.lit(SPREAD)).cast("int"))
    copies = least.select("a", "m", F.explode(F.sequence(F.lit(0), F.lit(SPREAD - 1))).alias("part"))
    return dealt.join(copies, ["a", "part"]).select("a", "b", "m")


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    return _with_least(both.where("b > a"), least).select(F.col("b").alias("a"), F.col("m").alias("b"))


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = down.groupBy("a").agg(F.min("b").alias("m"))
    side = _with_least(down, least).where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return side.unionByName(least.select("a", F.col("m").alias("b")))


#: So few edges are joined on the driver at once (some 2 MB); a round of jobs costs more than that, on any cluster.
FEW = 50_000


def _rooted(edges: pa.Table) -> pa.Table:
    """(node, root) of an edge table in memory, as ``connected_components`` gives them."""
    up: dict = {}

    def top(x):
        while up[x] != x:
            up[x] = x = up[up[x]]
        return x

    for a, b in zip(edges.column("a").to_pylist(), edges.column("b").to_pylist()):
        up.setdefault(a, a)
        up.setdefault(b, b)
        a, b = top(a), top(b)
        up[max(a, b)] = min(a, b)
    rows = [(x, r) for x in up if (r := top(x)) != x]
    return pa.table({name: pa.array([r[i] for r in rows], edges.schema.field("a").type) for i, name in enumerate(("node", "root"))})


def connected_components(edges: DataFrame, tag: str = "components", limit: int = 60, few: int = FEW) -> DataFrame:
    """(node, root) for every node of ``edges`` (columns a, b), root the smallest node reachable.

    Roots themselves and nodes without edges are not listed.  Self-loops and
    repeated edges do no harm; edges with a null end are ignored; an empty edge
    table gives an empty result.  ``limit`` bounds the rounds (their number
    grows with the logarithm of the longest path) and an error is raised
    rather than an unfinished result returned.  As soon as at most ``few``
    edges are left, the driver joins them; the result is the same.
    """
    now = written(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), tag)
    was = None
    for _ in range(limit):
        state = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if state == was or not state[0]:
            return now.select(F.col("a").alias("node"), F.col("b").alias("root"))
        if state[0] <= few:
            left = _rooted(now.toArrow())
            forget(now)
            kind = now.schema["a"].dataType
            return written(now.sparkSession.createDataFrame(left, T.StructType([T.StructField("node", kind), T.StructField("root", kind)])), tag, 1)
        was, old = state, now
        now = written(_small_star(_large_star(old).distinct()).distinct(), tag)
        forget(old)
    raise RuntimeError(f"components did not settle in {limit} rounds")
