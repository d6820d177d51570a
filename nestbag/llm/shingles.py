"""Near copies by SimHash fingerprints and exact Jaccard similarity of word shingles, found without loss.

A document is the set of its shingles' hashes.  Its fingerprint is a SimHash of
that set; the inverted index over fingerprint bytes of ``simhash`` groups all
documents within DISTANCE bits.  Such groups are candidates, checked exactly
below.  No index over bytes finds every pair of a similarity like 0.8, whose
fingerprints need not share one; shingle lists add the pairs between groups
that it can't guarantee, and what lies inside a group needs no list.

Let all shingles stand in one
order.  Two sets of similarity t share t of the larger one or more, so their
first n - ceil(t * n) + m shingles have the smaller m in common or more: lists
by those shingles hold every similar pair that often, whatever the order and
the number of rows.  The order puts shingles last that are common in a sample
of the documents, which grows with them; that keeps lists short and changes no
result.

Pairs of similar sizes that share enough lists, and documents that meet many of
similar sizes in one list, are chained, with the fingerprints' groups, into blocks.  A block brings its sets together once; inside, a pair is measured
exactly unless its sizes or the parity bitmaps of the sets prove it too far
apart.  A large block is cut by size, so that similar sets lie in one class or
in two that follow each other, and classes into parts; every two parts that may
hold similar sets are compared in a task of their own, so no pair is left out,
no task holds more than two, and a text is not sent to sizes unlike its own.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window as W

from nestbag.llm.arrow import as_bytes, by_size, pieces, to_binary
from nestbag.llm.components import connected_components, spread_join
from nestbag.llm.simhash import _hashes, fingerprints, indexed_links, name_groups
from nestbag.storage import written

#: Bits by which the fingerprints of a group's neighbours differ at most; at this distance the index is exact.
DISTANCE = 3
#: Documents in the sample that orders the shingles (one in ONE_IN at least), and shingles that it puts last.
SAMPLE, ONE_IN, COMMON = 10_000, 16, 250_000
#: A document's pairs in a list are counted if it meets at most so many there of its own size or a larger similar one.
SHORT = 32
#: Shingles in a part of a block.
IN_PART = 2_000_000
#: Bits of a parity bitmap.
PARITY = 1024


def shingle_set(raw: bytes, k: int, seed: int = 42) -> np.ndarray:
    """Sorted distinct hashes of a text's shingles."""
    return np.unique(np.array(_hashes(raw, k, seed), np.uint64))


def _digest(own: np.ndarray) -> bytes:
    return xxhash.xxh3_128_digest(own.tobytes())


def owed(n):
    """Listed shingles that a set of ``n`` shares with any similar set that owes as many or more."""
    return 1 + n // 20


def _prefix(own: np.ndarray, common: np.ndarray, counts: np.ndarray, similarity: tuple[int, int]) -> np.ndarray:
    """The shingles by which a set is listed: the first in order of count, then value."""
    over, under = similarity
    n = len(own)
    if not n:
        return own
    if len(common):
        at = np.minimum(np.searchsorted(common, own), len(common) - 1)
        own = own[np.lexsort((own, np.where(common[at] == own, counts[at], 0)))]
    return own[: n - -(-over * n // under) + owed(n)]


def common_shingles(docs: DataFrame, text_col: str, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(value, count) of shingles that several sampled documents hold, by value; at most COMMON."""
    step = max(1, min(ONE_IN, docs.count() // SAMPLE))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            for raw in as_bytes(batch.column(0)):
                yield pa.RecordBatch.from_arrays([pa.array(shingle_set(raw, k).view(np.int64))], names=["s"])

    sampled = docs.select(text_col).where(F.pmod(F.xxhash64(text_col, F.lit(1)), F.lit(step)) == 0)
    counted = sampled.mapInArrow(run, "s long").groupBy("s").count().where("count > 1")
    got = counted.orderBy(F.desc("count"), "s").limit(COMMON).toArrow()
    values, counts = got.column("s").to_numpy().view(np.uint64), got.column("count").to_numpy()
    order = np.argsort(values)
    return values[order], counts[order]


def similar(sets: list[np.ndarray], similarity: tuple[int, int] = (4, 5)) -> list[tuple[int, int]]:
    """(member, root) pairs that span the groups of non-empty sets linked at ``similarity`` or more."""
    over, under = similarity
    size = np.array([len(s) for s in sets])
    bits = np.stack([np.packbits(np.bincount((s % np.uint64(PARITY)).astype(np.int64), minlength=PARITY) & 1) for s in sets]).view(np.uint64)

    def near(one: int, others: np.ndarray) -> np.ndarray:
        a, b = size[one], size[others]
        # so many shingles may stand in one of the two only; each changes one bit's parity
        apart = (under - over) * (a + b) // (under + over)
        may = np.flatnonzero((over * np.maximum(a, b) <= under * np.minimum(a, b)) & (np.bitwise_count(bits[others] ^ bits[one]).sum(1, dtype=np.int64) <= apart))
        hits = []
        for part in np.array_split(may, 1 + int(b[may].sum()) // 1_000_000):
            if len(part):
                held = [sets[i] for i in others[part]]
                flat = np.concatenate(held)
                at = np.minimum(np.searchsorted(sets[one], flat), a - 1)
                shared = np.add.reduceat(sets[one][at] == flat, np.concatenate(([0], np.cumsum(b[part])[:-1])), dtype=np.int64)
                hits.append(part[(under + over) * shared >= over * (a + b[part])])
        return np.concatenate(hits) if hits else may[:0]

    out = []
    left = np.argsort(size, kind="stable")
    while len(left) > 1:
        root, left = int(left[0]), left[1:]
        front = [root]
        while front and len(left):
            one = front.pop()
            # ``left`` is sorted by size: only sizes within the similarity are looked at
            a = int(np.searchsorted(size[left], -(-over * size[one] // under)))
            b = int(np.searchsorted(size[left], under * size[one] // over, "right"))
            found = a + near(one, left[a:b])
            if len(found):
                hit = left[found]
                out.extend((int(h), root) for h in hit)
                front.extend(int(h) for h in hit)
                left = np.delete(left, found)
    return out


def _chained(lists: DataFrame, similarity: tuple[int, int]) -> DataFrame:
    """(a, b) nodes to be compared, of (s, node, size, near): between groups ``near``, pairs that share what they owe, chains of those that meet many in a list."""
    over, under = similarity
    by = W.partitionBy("s").orderBy("node")
    shared = lists.select("s", "node", "size", "near", F.coalesce(F.lag("node").over(by), F.lead("node").over(by)).alias("other")).where("other is not null").drop("other")

    def solved(s: np.ndarray, node: np.ndarray, size: np.ndarray, near: np.ndarray) -> Iterator[pa.RecordBatch]:
        if len(s) < 2:
            return
        order = np.lexsort((size, s))
        s, node, size, near = s[order], node[order], size[order], near[order]
        # within a list by size: a document meets those behind it, up to ``end``, whose sizes are within the similarity
        list_ = np.concatenate(([0], np.cumsum(s[1:] != s[:-1]))) * (2 * under * int(size.max()))
        at = np.arange(len(s))
        end = np.searchsorted(list_ + size, list_ + under * size // over, "right")
        wide = np.flatnonzero(end - at - 1 > SHORT)
        few = np.where(end - at - 1 > SHORT, 0, end - at)
        found = []
        for step in range(1, SHORT + 1):
            i = np.flatnonzero(few > step)
            if not len(i):
                break
            i = i[near[i] != near[i + step]]
            found.append((node[i], node[i + step], owed(size[i])))
        chained = np.zeros(len(s) + 1, np.int64)
        np.add.at(chained, wide, 1)
        np.add.at(chained, end[wide] - 1, -1)
        i = np.flatnonzero(np.cumsum(chained)[:-1] > 0)
        i = i[near[i] != near[i + 1]]
        found.append((node[i], node[i + 1], np.zeros(len(i), np.int64)))
        for a, b, d in found:
            for at in range(0, len(a), 50_000):
                yield pa.RecordBatch.from_arrays([pa.array(x[at : at + 50_000]) for x in (a, b, d)], names=["a", "b", "owed"])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        rows = 0
        for batch in pieces(batches):
            if batch.num_rows:
                held.append([c.to_numpy() for c in batch.columns])
                rows += batch.num_rows
            if rows > 20_000 and held[-1][0][-1] != held[0][0][0]:
                s, *more = (np.concatenate(x) for x in zip(*held))
                cut = int(np.flatnonzero(s != s[-1])[-1]) + 1  # the last list may go on in the next batch
                yield from solved(s[:cut], *(x[:cut] for x in more))
                held, rows = [[s[cut:], *(x[cut:] for x in more)]], len(s) - cut
        if held:
            yield from solved(*(np.concatenate(x) for x in zip(*held)))

    pairs = shared.mapInArrow(run, "a long, b long, owed long")
    return pairs.groupBy("a", "b").agg(F.count("*").alias("n"), F.min("owed").alias("owed")).where("n >= owed").select("a", "b")


def _links(rows: DataFrame, k: int, similarity: tuple[int, int]) -> DataFrame:
    """Verified links (a, b binary digests) of each (block, i, j) of ``rows``, which also hold a text each."""

    def solved(held: dict[bytes, np.ndarray]) -> Iterator[pa.RecordBatch]:
        names = list(held)
        if len(names) > 1 and (found := similar(list(held.values()), similarity)):
            x = np.frombuffer(b"".join(names), np.uint8).reshape(-1, 16)
            a, b = np.array(found).T
            yield pa.RecordBatch.from_arrays([to_binary(x[a]), to_binary(x[b])], names=["a", "b"])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, {}
        for batch in pieces(batches):
            for *at, raw in zip(*(batch.column(c).to_pylist() for c in range(3)), as_bytes(batch.column(3))):
                if at != now:
                    yield from solved(held)
                    now, held = at, {}
                own = shingle_set(raw, k)
                if len(own):
                    held[_digest(own)] = own
        yield from solved(held)

    parts = ["block", "i", "j"]
    return rows.select(*parts, "text").repartition(*parts).sortWithinPartitions(*parts).mapInArrow(run, "a binary, b binary")


def _fingerprint_groups(nodes: DataFrame) -> DataFrame:
    """(node, root) by fingerprints: the groups that DISTANCE bits or fewer link among ``nodes`` (node, fp)."""
    prints = written(nodes.groupBy("fp").agg(F.min("node").alias("first"), F.count("*").alias("n")), "shingle-prints")
    same = nodes.join(prints.where("n > 1").select("fp", "first"), "fp").select(F.col("node").alias("a"), F.col("first").alias("b"))
    found = indexed_links(prints.select("fp"), 8, DISTANCE)
    for end in ("a", "b"):
        found = found.join(prints.select(F.col("fp").alias(end), F.col("first").alias(f"first_{end}")), end)
    return connected_components(same.unionByName(found.select(F.col("first_a").alias("a"), F.col("first_b").alias("b"))), "shingle-groups")


#: Parts of a size class at most.
MOST = 1_000_000


def _cells(docs: DataFrame, blocks: DataFrame, total: int, similarity: tuple[int, int], in_part: int) -> DataFrame:
    """(block, i, j, text) of all texts that must meet: ``docs`` has (_id, text), ``blocks`` (least_id, size, block).

    A block of up to ``in_part`` shingles is one cell.  In a larger one sizes
    fall into classes that are a little wider than the similarity, so similar
    sets are at most one class apart.
    """
    over, under = similarity
    wide = math.log(under / over) * 1.001  # so that rounding moves no similar pair further apart
    class_ = F.floor(F.log(F.col("size")) / F.lit(wide)).cast("int")
    known = blocks.where("size > 0").withColumn("class", class_)
    cut = known.groupBy("block", "class").agg(F.count("*").alias("n"), F.sum("size").alias("held"))
    class_parts = F.map_from_entries(F.collect_list(F.struct("class", F.ceil(F.col("held") / in_part).cast("long"))))
    cut = cut.groupBy("block").agg(F.sum("n").alias("n"), F.when(F.sum("held") > in_part, class_parts).alias("parts")).where("n > 1")
    members = spread_join(known, cut, "block", total).select("block", "parts", "least_id", "class")
    members = members.dropDuplicates(["block", "least_id", "class"])
    texts = docs.join(members, F.col("_id").eqNullSafe(F.col("least_id")))

    def met(step: int, cell):
        n = F.coalesce(F.try_element_at("parts", F.col("class") + step), F.lit(0).cast("long"))
        return F.when(n > 0, F.transform(F.sequence(F.lit(0).cast("long"), F.greatest(n - 1, F.lit(0))), cell)).otherwise(F.array().cast("array<struct<i:bigint,j:bigint>>"))

    def at(step: int, part):
        return (F.col("class") + step).cast("long") * MOST + part

    def cell(i, j):
        return F.struct(i.alias("i"), j.alias("j"))

    own = F.pmod(F.xxhash64("text"), F.try_element_at("parts", F.col("class")))
    texts = texts.withColumn("own", F.when(F.col("parts").isNotNull(), own))
    same = met(0, lambda q: cell(at(0, F.least("own", q)), at(0, F.greatest("own", q))))
    above, below = met(1, lambda q: cell(at(0, F.col("own")), at(1, q))), met(-1, lambda q: cell(at(-1, q), at(0, F.col("own"))))
    one = F.array(cell(F.lit(0).cast("long"), F.lit(0).cast("long")))
    cells = F.when(F.col("parts").isNull(), one).otherwise(F.concat(same, above, below))
    return texts.select("block", "text", F.explode(cells).alias("at")).select("block", "at.i", "at.j", "text")


def near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", *, k: int = 5, similarity: tuple[int, int] = (4, 5), in_part: int = IN_PART) -> DataFrame:
    """Each row's group: (id_col, digest binary, component).

    Rows are linked if the Jaccard similarity of their sets of ``k``-word
    shingles is at least ``similarity`` (a fraction); ``component`` is the
smallest id reachable over links, itself included.  Candidates are the groups
    of the fingerprint index and, between groups, pairs from shingle lists;
    all are measured exactly.  Words are as in
    ``simhash.with_fingerprints``; a text of fewer words is one shingle, and
    texts without words are copies of each other.  Equal sets are one node.
    Null ids take part; an empty table gives an empty result.
    """
    common, counts = common_shingles(docs, text_col, k)
    schema = T.StructType([T.StructField("_id", docs.schema[id_col].dataType), T.StructField("digest", T.BinaryType()), T.StructField("size", T.LongType()), T.StructField("fp", T.BinaryType()), T.StructField("prefix", T.ArrayType(T.LongType()))])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            texts = as_bytes(batch.column(1))
            sets = [shingle_set(raw, k) for raw in texts]
            prints = [fingerprints(sets[a:b], b - a) for a, b in by_size(texts)]
            first = [_prefix(s, common, counts, similarity).view(np.int64) for s in sets]
            ends = np.concatenate(([0], np.cumsum([len(x) for x in first]))).astype(np.int32)
            prefix = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.empty(0, np.int64), *first])))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([_digest(s) for s in sets], pa.binary()), pa.array([len(s) for s in sets], pa.int64()), to_binary(np.concatenate([np.empty((0, 8), np.uint8), *prints])), prefix], names=schema.names)

    shingled = written(docs.select(id_col, text_col).mapInArrow(run, schema), "shingles")
    node = F.xxhash64("digest").alias("node")  # names a node in groups and blocks, which a collision can only unite
    nodes = written(shingled.groupBy("digest").agg(F.min("_id").alias("least_id"), F.first("size").alias("size"), F.first("fp").alias("fp"), F.count("*").alias("n")), "nodes")
    near = _fingerprint_groups(nodes.where("size > 0").select(node, "fp"))
    lists = shingled.groupBy("digest").agg(F.first("size").alias("size"), F.first("prefix").alias("prefix")).select(node, "size", "prefix")
    lists = lists.join(near, "node", "left").select("node", "size", F.coalesce("root", "node").alias("near"), F.explode("prefix").alias("s"))
    chained = _chained(lists, similarity).unionByName(near.select(F.col("node").alias("a"), F.col("root").alias("b")))
    groups = connected_components(chained, "shingle-blocks")
    blocks = written(nodes.select("*", node).join(groups, "node", "left").select("least_id", "size", F.coalesce("root", "node").alias("block")), "blocks")
    found = _links(_cells(docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("text")), blocks, blocks.count(), similarity, in_part), k, similarity)
    joined = connected_components(found, "shingle-links").select(F.col("node").alias("digest"), "root")
    named = name_groups(nodes, joined, "digest")
    return spread_join(shingled.select("_id", "digest"), named, "digest", shingled.count()).select(F.col("_id").alias(id_col), "digest", "component")
