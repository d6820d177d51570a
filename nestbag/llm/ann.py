"""Approximate nearest neighbours by robust-pruned directed graphs, one a shard.

Vectors are dealt to shards by hash; each shard builds one graph.  Points enter
in batches: a greedy beam search on the graph so far proposes neighbours, and
relaxed distance pruning keeps those that no kept neighbour lies ``relax``
times closer to, so edges stay diverse.  Reverse edges are added and pruned
the same way.  Every query is beam-searched in every shard and the shards'
best are merged with exact scores.  Graphs are built once and stored; the search
is dealt to tasks by shard and by part of the queries.

Largest inner products are found by distances: a vector of norm r gets one more
coordinate sqrt(max r^2 - r^2), after which nearer means larger product.
"""

from __future__ import annotations

import pickle
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window as W

from nestbag.llm.arrow import pieces
from nestbag.storage import written


class Graph:
    """A navigable graph over the rows of ``x`` (distinct vectors, float32)."""

    def __init__(self, x: np.ndarray, *, degree: int = 32, beam: int = 64, relax: float = 1.2, batch: int = 256, seed: int = 1):
        norms = np.einsum("ij,ij->i", x, x, dtype=np.float64)
        extra = np.sqrt(np.maximum(norms.max() - norms, 0))
        self.x = np.concatenate((x, extra[:, None]), axis=1).astype(np.float32)
        self.sq = np.einsum("ij,ij->i", self.x, self.x)
        self.degree, self.relax = degree, np.float32(relax * relax)
        n = len(x)
        self.edges = np.full((n, 2 * degree), -1, np.int32)
        self.count = np.zeros(n, np.int32)
        order = np.random.default_rng(seed).permutation(n).astype(np.int32)
        self.ring = np.empty(n, np.int32)  # one more edge from each node to the next to come: every node can be reached
        self.ring[order] = np.roll(order, -1)
        first = order[: min(n, 128)]
        d = self._between(self.x[first], np.broadcast_to(first, (len(first), len(first))))
        np.fill_diagonal(d, np.inf)
        self._link(first, self._prune(first, np.broadcast_to(first, d.shape).copy(), d))
        self.entries = first[: min(len(first), 12)]
        done = len(first)
        while done < n:
            points = order[done : done + min(batch, done)]
            ids, d = self.search(self.x[points], beam)
            self._link(points, self._prune(points, ids, d))
            done += len(points)

    @staticmethod
    def stored(x: np.ndarray, edges: np.ndarray, ring: np.ndarray, entries: np.ndarray, degree: int) -> "Graph":
        """A graph that was built before."""
        g = Graph.__new__(Graph)
        norms = np.einsum("ij,ij->i", x, x, dtype=np.float64)
        g.x = np.concatenate((x, np.sqrt(np.maximum(norms.max() - norms, 0))[:, None]), axis=1).astype(np.float32)
        g.sq = np.einsum("ij,ij->i", g.x, g.x)
        g.edges, g.ring, g.entries, g.degree = edges, ring, entries, degree
        return g

    def _between(self, q: np.ndarray, ids: np.ndarray) -> np.ndarray:
        """Squared distances less each query's own square: (queries, ids a query)."""
        return self.sq[ids] - 2 * np.matmul(self.x[ids], q[:, :, None])[:, :, 0]

    def search(self, q: np.ndarray, beam: int, wide: int = 4) -> tuple[np.ndarray, np.ndarray]:
        """The ``beam`` nearest nodes found for each query (-1 where fewer) and their relative distances.

        All queries advance together, each expanding its ``wide`` nearest open nodes a step.
        """
        b, n = len(q), len(self.x)
        seen = np.zeros((b, n + 1), bool)
        ids = np.full((b, beam), -1, np.int32)
        dist = np.full((b, beam), np.inf, np.float32)
        opened = np.ones((b, beam), bool)
        e = self.entries[:beam]
        ids[:, : len(e)] = e
        dist[:, : len(e)] = self._between(q, np.broadcast_to(e, (b, len(e))))
        opened[:, : len(e)] = False
        seen[:, e] = True
        rank = np.argsort(dist, axis=1)
        ids, dist, opened = (np.take_along_axis(z, rank, 1) for z in (ids, dist, opened))
        rows = np.arange(b)
        while len(rows):
            turn = np.cumsum(~opened[rows], axis=1)
            pick = ~opened[rows] & (turn <= wide)
            live = pick.any(1)
            rows, pick = rows[live], pick[live]
            if not len(rows):
                break
            r, c = np.nonzero(pick)
            opened[rows[r], c] = True
            slot = turn[live][r, c] - 1
            nb = np.full((len(rows), wide, self.edges.shape[1] + 1), -1, np.int32)
            at = ids[rows[r], c]
            nb[r, slot, :-1] = self.edges[at]
            nb[r, slot, -1] = self.ring[at]
            nb = nb.reshape(len(rows), -1)
            nb[(nb < 0) | seen[rows[:, None], nb]] = n
            nb.sort(axis=1)
            nb[:, 1:][nb[:, 1:] == nb[:, :-1]] = n
            width = int((nb < n).sum(1).max(initial=0))
            if not width:
                continue
            nb.sort(axis=1)
            nb = nb[:, :width]
            fresh = nb < n
            seen[rows[:, None], nb] = True
            d = np.where(fresh, self._between(q[rows], np.where(fresh, nb, 0)), np.inf).astype(np.float32)
            all_d = np.concatenate((dist[rows], d), axis=1)
            keep = np.argsort(all_d, axis=1)[:, :beam]
            dist[rows] = np.take_along_axis(all_d, keep, 1)
            ids[rows] = np.take_along_axis(np.concatenate((ids[rows], np.where(fresh, nb, -1)), axis=1), keep, 1)
            opened[rows] = np.take_along_axis(np.concatenate((opened[rows], ~fresh), axis=1), keep, 1)
        return ids, dist

    def _prune(self, points: np.ndarray, ids: np.ndarray, dist: np.ndarray) -> np.ndarray:
        """At most ``degree`` diverse neighbours of each point among its candidates; -1 fills up."""
        dist = dist + self.sq[points][:, None]
        alive = (ids >= 0) & (ids != points[:, None]) & np.isfinite(dist)
        rank = np.argsort(np.where(alive, dist, np.inf), axis=1)
        ids, dist, alive = (np.take_along_axis(z, rank, 1) for z in (ids, dist, alive))
        v, sq = self.x[np.maximum(ids, 0)], self.sq[np.maximum(ids, 0)]
        out = np.full((len(points), self.degree), -1, np.int32)
        rows = np.arange(len(points))
        for j in range(self.degree):
            rows = rows[alive[rows].any(1)]
            if not len(rows):
                break
            c = alive[rows].argmax(1)
            out[rows, j] = ids[rows, c]
            chosen = v[rows, c]
            gap = sq[rows] + sq[rows, c][:, None] - 2 * np.matmul(v[rows], chosen[:, :, None])[:, :, 0]
            alive[rows] &= self.relax * gap > dist[rows]
            alive[rows, c] = False
        return out

    def _link(self, points: np.ndarray, chosen: np.ndarray) -> None:
        """Set the out-edges of ``points`` and add the reverse ones; nodes with too many are pruned."""
        full = self.edges.shape[1]
        self.edges[points, : chosen.shape[1]] = chosen
        self.edges[points, chosen.shape[1] :] = -1
        self.count[points] = (chosen >= 0).sum(1)
        r, c = np.nonzero(chosen >= 0)
        to, back = chosen[r, c], points[r]
        by = np.argsort(to, kind="stable")
        to, back = to[by], back[by]
        starts = np.flatnonzero(np.concatenate(([True], to[1:] != to[:-1]))) if len(to) else np.empty(0, int)
        crowded = []
        for a, b in zip(starts.tolist(), [*starts[1:].tolist(), len(to)]):
            v, new = int(to[a]), back[a:b]
            k = int(self.count[v])
            new = new[~np.isin(new, self.edges[v, :k])]
            if k + len(new) <= full:
                self.edges[v, k : k + len(new)] = new
                self.count[v] = k + len(new)
            else:
                crowded.append((v, np.concatenate((self.edges[v, :k], new))))
        for a in range(0, len(crowded), 256):
            part = crowded[a : a + 256]
            nodes = np.array([v for v, _ in part], np.int32)
            ids = np.full((len(part), max(len(x) for _, x in part)), -1, np.int32)
            for i, (_, x) in enumerate(part):
                ids[i, : len(x)] = x
            d = np.where(ids >= 0, self._between(self.x[nodes], np.maximum(ids, 0)), np.inf)
            kept = self._prune(nodes, ids, d)
            self.edges[nodes] = -1
            self.edges[nodes, : self.degree] = kept
            self.count[nodes] = (kept >= 0).sum(1)


class Shard:
    """The graph of one shard's distinct vectors and the ids that hold each of them."""

    def __init__(self, x: np.ndarray, rows: list[list], graph: Graph):
        self.x, self.rows, self.graph = x, rows, graph

    @staticmethod
    def build(ids: list, vectors: np.ndarray, **options) -> "Shard":
        x, of = np.unique(vectors, axis=0, return_inverse=True)
        order = np.argsort(of, kind="stable")
        cuts = np.searchsorted(of[order], np.arange(len(x) + 1))
        rows = [list(dict.fromkeys(ids[j] for j in order[a:b])) for a, b in zip(cuts[:-1], cuts[1:])]
        return Shard(x, rows, Graph(_scaled(x), **options))

    def dump(self) -> bytes:
        g = self.graph
        return pickle.dumps((self.x, self.rows, g.edges, g.ring, g.entries, g.degree), protocol=5)

    @staticmethod
    def load(blob: bytes) -> "Shard":
        x, rows, *graph = pickle.loads(blob)
        return Shard(x, rows, Graph.stored(_scaled(x), *graph))

    def nearest(self, q: np.ndarray, k: int, beam: int) -> list[list[tuple[float, object]]]:
        """For each query up to ``k`` (score, id) pairs besides its own, and all that tie with the last; best first, ties by id."""
        scaled = (q / np.abs(q).max(1, keepdims=True)).astype(np.float32)
        found = self.graph.search(np.concatenate((scaled, np.zeros((len(q), 1), np.float32)), axis=1), max(beam, k + 1))[0]
        out = []
        for v, ids in zip(q, found):
            ids = ids[ids >= 0]
            score = (self.x[ids] * v).sum(1)
            top = np.argsort(-score, kind="stable")[: k + 1]
            floor = score[top[-1]] if len(top) else 0
            pairs = [(float(score[i]), r) for i in np.flatnonzero(score >= floor) for r in self.rows[ids[i]]]
            pairs.sort(key=lambda p: (-p[0], p[1] is None, p[1]))
            out.append(pairs)
        return out


def _scaled(x: np.ndarray) -> np.ndarray:
    """Single precision of a size that its squares fit; one factor for all vectors changes no order."""
    return (x / np.abs(x).max()).astype(np.float32)


def usable(vector: str) -> Column:
    """Vectors that are not null, have no null or non-finite component and are not all zero."""
    bad = F.exists(vector, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return F.col(vector).isNotNull() & (F.size(vector) > 0) & ~F.coalesce(bad, F.lit(True)) & F.exists(vector, lambda x: x != 0)


def search(
    embeddings: DataFrame,
    id_col: str = "vec_id",
    vector_col: str = "embedding",
    *,
    is_query: Column | None = None,
    k: int = 20,
    rows_in_shard: int = 8192,
    queries_in_part: int = 512,
    degree: int = 32,
    beam: int = 64,
    search_beam: int = 256,
) -> DataFrame:
    """(query_id, rank int from 1, vec_id, score double): each query's ``k`` nearest rows but its own.

    Queries are the rows where ``is_query`` holds (on columns ``id`` and ``v``;
    id divisible by 20 unless given); candidates are all rows.  Rows that are
    not ``usable`` take no part; vectors are only compared with those of equal
    length.  Rows that are equal in id and vector count once; an id that stands
    with several vectors is a candidate, and a query, with each of them.  Equal
    vectors are one node; of each the k + 1 smallest ids are kept, which is all
    that a result of k can hold, so a vector that many rows share does not grow
    its shard.  A null id never is a query.  Ties go to the smaller id, null
    last.  An empty table gives an empty result.

    Work grows with queries times shards: each (shard, part of the queries) is
    an item of its own, which gets the shard's stored graph and its queries.
    """
    kind = embeddings.schema[id_col].dataType
    rows = written(embeddings.select(F.col(id_col).alias("id"), F.col(vector_col).cast("array<double>").alias("v")).where(usable("v")).distinct(), "vectors")
    wanted = (F.col("id") % 20 == 0) if is_query is None else is_query
    n, n_queries = rows.agg(F.count("*"), F.count_if(wanted)).first()
    shards, parts = max(1, round(n / rows_in_shard)), max(1, -(-n_queries // queries_in_part))
    by_vector = W.partitionBy("v").orderBy(F.col("id").asc_nulls_last())
    dims = F.size("v").cast("long") * F.lit(1 << 24)
    base = rows.withColumn("n", F.row_number().over(by_vector)).where(F.col("n") <= k + 1).select((dims + F.pmod(F.xxhash64("v"), F.lit(shards))).alias("shard"), "id", "v")

    def build(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, ids, vectors = None, [], []

        def built() -> Iterator[pa.RecordBatch]:
            if ids:
                blob = Shard.build(ids, np.concatenate(vectors), degree=degree, beam=beam).dump()
                yield pa.RecordBatch.from_arrays([pa.array([now], pa.int64()), pa.array([blob], pa.binary())], names=["shard", "graph"])

        for batch in pieces(batches):
            where, names = batch.column(0).to_numpy(), batch.column(1).to_pylist()
            for a, b in _runs(where):
                if where[a] != now:
                    yield from built()
                    now, ids, vectors = where[a], [], []
                ids += names[a:b]
                vectors.append(_matrix(batch.column(2).slice(a, b - a)))
        yield from built()

    # A range of keys to a partition, four partitions a shard: hardly two shards meet in one.
    dealt = base.repartitionByRange(min(4 * shards, 20_000), "shard").sortWithinPartitions("shard", "id")
    graphs = written(dealt.mapInArrow(build, "shard long, graph binary"), "graphs")
    part = F.pmod(F.xxhash64("id", "v"), F.lit(parts)).cast("int")
    asked = rows.where(wanted).select(F.explode(F.transform(F.sequence(F.lit(0), F.lit(shards - 1)), lambda i: dims + i)).alias("shard"), part.alias("part"), F.lit(None).cast("binary").alias("graph"), "id", "v")
    copies = graphs.select("shard", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part"), "graph", F.lit(None).cast(kind).alias("id"), F.lit(None).cast("array<double>").alias("v"))
    schema = T.StructType([T.StructField("query_id", kind), T.StructField("query", T.IntegerType()), T.StructField("vec_id", kind), T.StructField("score", T.DoubleType())])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, shard = None, None
        for batch in pieces(batches, rows=256):
            t = batch.schema.field(3).type
            where, names = np.stack([batch.column(c).to_numpy() for c in (0, 1)], axis=1), batch.column(3).to_pylist()
            item = where[:, 0] * (1 << 24) + where[:, 1]
            for a, b in _runs(item):
                if (graph := batch.column(2)[a]).is_valid:  # a shard's graph comes before the queries of its item
                    now, shard = item[a], Shard.load(graph.as_py())
                    a += 1
                if a == b or now != item[a]:
                    continue
                q = _matrix(batch.column(4).slice(a, b - a))
                out = []
                for name, v, pairs in zip(names[a:b], q, shard.nearest(q, k, search_beam)):
                    own = zlib.crc32(v.tobytes()) & 0x7FFFFFFF
                    out += [(name, own, r, s) for s, r in [p for p in pairs if p[1] != name][:k]]
                cols = list(zip(*out)) if out else [(), (), (), ()]
                yield pa.RecordBatch.from_arrays([pa.array(c, x) for c, x in zip(cols, (t, pa.int32(), t, pa.float64()))], names=schema.names)

    items = copies.unionByName(asked).repartitionByRange(min(2 * shards * parts, 20_000), "shard", "part")
    found = items.sortWithinPartitions("shard", "part", F.col("graph").isNull()).mapInArrow(run, schema)
    best = W.partitionBy("query_id", "query").orderBy(F.desc("score"), F.asc_nulls_last("vec_id"))
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _runs(keys: np.ndarray) -> list[tuple[int, int]]:
    """[a, b) of the runs of equal keys."""
    cuts = np.flatnonzero(keys[1:] != keys[:-1]) + 1
    return list(zip([0, *cuts.tolist()], [*cuts.tolist(), len(keys)]))


def _matrix(vectors: pa.Array) -> np.ndarray:
    return vectors.flatten().to_numpy(zero_copy_only=False).reshape(len(vectors), -1)
