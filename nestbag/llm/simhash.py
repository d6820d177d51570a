"""SimHash near-duplicate detection over a byte-position inverted index.

A fingerprint is a row of bytes.  Two fingerprints that differ in at most d
bits share at least (bytes - d) bytes at equal positions, so the index need
only find pairs that reach that count.  Lists of single bytes would hold
n / 256 documents each; instead the index keys are small *sets* of positions
chosen so that any pair reaching the count agrees on at least one whole set:
for 8 bytes and 5 matches, the eight triples inside the two halves (any five
of eight positions put three into one half).  Within a list the shared
positional bytes of a pair are tallied, pairs below the count are discarded,
and the rest are verified by Hamming distance.

Lists never emit their pairs.  A breadth-first search that compares each found
document with those not yet found returns a spanning forest: the links of a
group of g near copies are g - 1 rows, and nearly linear work.
"""

from __future__ import annotations

import random
from collections.abc import Iterable, Iterator, Sequence
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestbag.llm.arrow import as_bytes, by_size, fixed_width, own_name, pieces, to_binary
from nestbag.llm.components import connected_components, spread_join
from nestbag.storage import written

#: Odd multipliers that derive further 64-bit words from one hash (fixed values, from the 64-bit golden ratio and xxHash's primes).
_MIX = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63)


def _hashes(raw: bytes, k: int, seed: int) -> list[int]:
    words = raw.lower().split()
    if not words:
        return []
    h = xxhash.xxh64_intdigest
    if len(words) < k:
        return [h(b" ".join(words), seed)]
    if k == 1:
        return [h(w, seed) for w in words]
    joined = b" ".join(words)
    ends, at = [], -1
    for w in words:
        at += len(w) + 1
        ends.append(at)
    starts = [0, *(e + 1 for e in ends)]
    return [h(joined[a:b], seed) for a, b in zip(starts, ends[k - 1 :])]


def _widened(h: np.ndarray, words: int) -> np.ndarray:
    """(n, words) 64-bit values from n hashes; the first column is the hash itself."""
    out = [h]
    for i in range(1, words):
        x = (h ^ np.uint64(i)) * np.uint64(_MIX[i % len(_MIX)])
        x = (x ^ (x >> np.uint64(29))) * np.uint64(_MIX[(i + 1) % len(_MIX)])
        out.append(x ^ (x >> np.uint64(32)))
    return np.stack(out, axis=1)


#: Bits of each byte value, highest first.
_BITS = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1).astype(np.float64)


def fingerprint_bytes(texts: list[bytes], k: int = 3, words: int = 1, seed: int = 42) -> np.ndarray:
    """(texts, 8 * words) bytes: the fingerprints of the texts' shingle hashes, repeats included."""
    return fingerprints((_hashes(raw, k, seed) for raw in texts), len(texts), words)


def fingerprints(hashes: Iterable[Sequence[int]], n: int, words: int = 1) -> np.ndarray:
    """(n, 8 * words) bytes, a row for each of ``hashes``: each 64-bit word big-endian, a bit set if set in over half of them.

    Longer texts count byte values by position and spread the counts over the
    bits; short ones are unpacked together.
    """
    width = 8 * words
    out = np.zeros((n, width), np.uint8)
    shift = 256 * np.arange(width)
    held: list[Sequence[int]] = []
    rows: list[int] = []
    size = 0

    def flush() -> None:
        nonlocal size
        if rows:
            lengths = np.array([len(x) for x in held])
            wide = _widened(np.array([h for x in held for h in x], np.uint64), words).astype(">u8")
            bits = np.unpackbits(wide.view(np.uint8).reshape(-1, width), axis=1)
            sums = np.add.reduceat(bits, np.concatenate(([0], np.cumsum(lengths)[:-1])), axis=0, dtype=np.uint32)
            out[rows] = np.packbits(sums * 2 > lengths[:, None], axis=1)
            held.clear()
            rows.clear()
            size = 0

    for i, h in enumerate(hashes):
        if len(h) > 40:
            counts = np.zeros(256 * width, np.int64)
            for a in range(0, len(h), 1 << 16):
                wide = _widened(np.array(h[a : a + (1 << 16)], np.uint64), words).astype(">u8")
                counts += np.bincount((wide.view(np.uint8).reshape(-1, width) + shift).ravel(), minlength=256 * width)
            out[i] = np.packbits((counts.reshape(width, 256) @ _BITS).ravel() * 2 > len(h))
        elif len(h):
            held.append(h)
            rows.append(i)
            size += len(h)
            if size > 1 << 14:
                flush()
    flush()
    return out


def with_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", *, k: int = 3, words: int = 1, seed: int = 42) -> DataFrame:
    """(id_col, fp binary) of every row.

    A-Z are lower-cased, words are runs of anything but ASCII white space,
    shingles have ``k`` words and count as often as they occur; a text of fewer
    words is one shingle, a text without words (or null) has fingerprint zero.
    Repeated rows are kept; other columns are not read.
    """
    kind = docs.schema[id_col].dataType

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            texts = as_bytes(batch.column(1))
            parts = [fingerprint_bytes(texts[a:b], k, words, seed) for a, b in by_size(texts)]
            if parts:
                yield pa.RecordBatch.from_arrays([batch.column(0), to_binary(np.concatenate(parts))], names=[id_col, "fp"])

    return docs.select(id_col, text_col).mapInArrow(run, T.StructType([T.StructField(id_col, kind), T.StructField("fp", T.BinaryType())]))


# --- index keys -------------------------------------------------------------


def guaranteed_sets(n_bytes: int, distance: int) -> list[tuple[int, ...]]:
    """Position sets of which any pair within ``distance`` bits shares one whole.

    With m = n_bytes - distance matches guaranteed, the positions are cut into
    parts and sets of ceil(m / parts) positions are taken inside each part: m
    matches put that many into some part.
    """
    least = n_bytes - distance
    if least < 1:
        raise ValueError("no byte is guaranteed to match at this distance")
    parts = 2 if least > 2 else 1
    size = -(-least // parts)
    cut = np.array_split(np.arange(n_bytes), parts)
    return [tuple(int(x) for x in c) for part in cut for c in combinations(part.tolist(), size)]


def drawn_sets(n_bytes: int, size: int, count: int, seed: int = 7) -> list[tuple[int, ...]]:
    """``count`` distinct position sets, every position used about equally often."""
    rng, out, pool = random.Random(seed), [], []
    seen = set()
    while len(out) < count:
        if len(pool) < size:
            pool = rng.sample(range(n_bytes), n_bytes)
        c = tuple(sorted(pool[:size]))
        pool = pool[size:]
        if c not in seen:
            seen.add(c)
            out.append(c)
    return out


def _key(number: int, positions: tuple[int, ...]) -> Column:
    """List of a position set and the bytes there; hashed, since verification undoes a collision."""
    return F.xxhash64(F.lit(number), *(F.substring("fp", p + 1, 1) for p in positions))


def index_rows(prints: DataFrame, sets: list[tuple[int, ...]], deeper: dict[int, list[tuple[int, ...]]] | None = None, hot: int = 200_000) -> DataFrame:
    """(key, fp): one row for each distinct fingerprint and position set.

    A list of more than ``hot`` fingerprints is cut into finer lists by the
    position sets in ``deeper``; a pair that reaches the match count also
    shares one of those.  Without ``deeper`` it is dealt into parts, and every
    two parts make a list, so each pair still meets.  Only the keys of such
    lists are counted out first.
    """
    pairs = [F.struct(F.lit(i).alias("set"), _key(i, s).alias("key")) for i, s in enumerate(sets)]
    rows = prints.select("fp", F.explode(F.array(*pairs)).alias("x")).select("fp", "x.set", "x.key")
    if not deeper:
        large = rows.groupBy("key").count().where(F.col("count") > hot).select("key", F.ceil(2 * F.col("count") / hot).cast("int").alias("parts"))
        own = F.pmod(F.xxhash64(F.lit("part"), "fp"), F.col("parts")).cast("int")
        met = F.transform(F.sequence(F.lit(0), F.col("parts") - 1), lambda q: F.xxhash64("key", F.least("own", q), F.greatest("own", q)))
        dealt = rows.join(large, "key", "left").withColumn("own", own)
        return dealt.select(F.explode(F.when(F.col("parts").isNull(), F.array("key")).otherwise(met)).alias("key"), "fp")
    large = rows.groupBy("key").count().where(F.col("count") > hot).select("key", F.lit(True).alias("large"))
    finer = None
    for i, more in deeper.items():
        cut = F.array(*(F.xxhash64("key", F.lit(j), *(F.substring("fp", p + 1, 1) for p in c)) for j, c in enumerate(more)))
        finer = F.when(F.col("set") == i, cut) if finer is None else finer.when(F.col("set") == i, cut)
    keys = F.when(F.col("large"), finer).otherwise(F.array("key"))
    return rows.join(large, "key", "left").select(F.explode(keys).alias("key"), "fp")


def guaranteed_deeper(sets: list[tuple[int, ...]], n_bytes: int, distance: int) -> dict[int, list[tuple[int, ...]]]:
    """Further positions for each set: the matches still owed among the positions outside it."""
    owed = n_bytes - distance
    out = {}
    for i, s in enumerate(sets):
        rest = [p for p in range(n_bytes) if p not in s]
        out[i] = list(combinations(rest, max(1, owed - len(s))))
    return out


# --- search inside a list ---------------------------------------------------


#: Lists of at most so many fingerprints are compared together with the others of their batch.
SHORT = 48


def _linked(x: np.ndarray, distance: int, least: int) -> np.ndarray:
    """Rows of XORed fingerprints that pass the tally of shared positional bytes and then the bit count."""
    near = np.flatnonzero((x == 0).sum(1) >= least)
    return near[np.bitwise_count(x[near]).sum(1, dtype=np.int32) <= distance]


def forest(prints: np.ndarray, distance: int, least: int) -> list[tuple[int, int]]:
    """(member, root) pairs that span the groups linked at ``distance`` bits or fewer.

    ``prints`` is (n, bytes).  ``least`` is the number of positional bytes that
    a linked pair shares at least; it is tallied first and spares the rest the
    bit count.
    """
    n, width = prints.shape
    left = np.arange(n)
    out = []
    while len(left) > 1:
        root, left = int(left[0]), left[1:]
        front = [root]
        while front and len(left):
            near = _linked(prints[left] ^ prints[front.pop()], distance, least)
            if len(near):
                hit = left[near]
                out.extend((int(h), root) for h in hit)
                front.extend(int(h) for h in hit)
                left = np.delete(left, near)
    return out


def links(index: DataFrame, n_bytes: int, distance: int, least: int) -> DataFrame:
    """Verified links (a, b binary) that span each list of ``index``."""

    def solved(keys: np.ndarray, x: np.ndarray) -> Iterator[pa.RecordBatch]:
        if len(keys) < 2:
            return
        starts = np.concatenate(([0], np.flatnonzero(keys[1:] != keys[:-1]) + 1))
        sizes = np.diff(np.append(starts, len(keys)))
        group = np.repeat(np.arange(len(starts)), sizes)
        short = (sizes <= SHORT)[group]
        linked = [np.flatnonzero(sizes > SHORT)]
        for step in range(1, SHORT):  # short lists: all at once, rows that stand ``step`` apart
            i = np.flatnonzero((keys[step:] == keys[:-step]) & short[step:])
            if not len(i):
                break
            for part in np.array_split(i, -(-len(i) // 200_000)):
                near = _linked(x[part] ^ x[part + step], distance, least)
                linked.append(np.unique(group[part[near]]))
        for g in np.unique(np.concatenate(linked)):
            own = x[starts[g] : starts[g] + sizes[g]]
            if found := forest(own, distance, least):
                a, b = np.array(found).T
                yield pa.RecordBatch.from_arrays([to_binary(own[a]), to_binary(own[b])], names=["a", "b"])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, x = np.empty(0, np.int64), np.empty((0, n_bytes), np.uint8)
        for batch in pieces(batches):
            if not batch.num_rows:
                continue
            keys = np.concatenate((keys, batch.column(0).to_numpy()))
            x = np.concatenate((x, fixed_width(batch.column(1), n_bytes)))
            cut = int(np.searchsorted(keys, keys[-1]))  # the last list may go on in the next batch
            yield from solved(keys[:cut], x[:cut])
            keys, x = keys[cut:], x[cut:]
        yield from solved(keys, x)

    return index.repartition("key").sortWithinPartitions("key").mapInArrow(run, "a binary, b binary")


def indexed_links(prints: DataFrame, n_bytes: int, distance: int, sets: list[tuple[int, ...]] | None = None, least: int | None = None, hot: int = 200_000) -> DataFrame:
    """Links (a, b binary) that span the groups of distinct fingerprints ``fp`` within ``distance`` bits, found by the index.

    Without ``sets`` the guaranteed ones are used, by which no link is missed.
    """
    if sets is None:
        sets = guaranteed_sets(n_bytes, distance)
        deeper = guaranteed_deeper(sets, n_bytes, distance)
        least = n_bytes - distance
    else:
        deeper = None
        least = 1 if least is None else least
    return links(index_rows(prints, sets, deeper, hot), n_bytes, distance, least)


def near_duplicates(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    *,
    k: int = 3,
    words: int = 1,
    distance: int = 3,
    sets: list[tuple[int, ...]] | None = None,
    least: int | None = None,
    hot: int = 200_000,
) -> DataFrame:
    """Each row's fingerprint and group: (id_col, fp binary, component).

    Two fingerprints are linked when they differ in at most ``distance`` bits;
    ``component`` is the smallest id reachable over links, itself included.
    Equal fingerprints are one node, so copies cost one row each and no pairs.
    Without ``sets`` the position sets that guarantee every link are used; with
    ``sets`` (for distances that guarantee no byte) the index finds a link if
    the pair agrees on one of them whole.

    Null and empty texts share fingerprint zero and are linked like any other.
    Null ids are kept and take part, but never name a group unless all ids in
    it are null.  Repeated ids share whatever their rows reach.  An empty table
    gives an empty result; columns of other names are not read.  An output
    column that would be called like ``id_col`` gets an underscore behind.
    """
    n_bytes = 8 * words
    prints = written(with_fingerprints(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), "id", "text", k=k, words=words), "simhash")
    nodes = written(prints.groupBy("fp").agg(F.min("id").alias("least_id"), F.count("*").alias("n")), "simhash-nodes")
    found = indexed_links(nodes.select("fp"), n_bytes, distance, sets, least, hot)
    groups = connected_components(found, "simhash-links").select(F.col("node").alias("fp"), "root")
    named = name_groups(nodes, groups, "fp")
    fp, component = own_name([id_col], "fp"), own_name([id_col], "component")
    return spread_join(prints, named, "fp", prints.count()).select(F.col("id").alias(id_col), F.col("fp").alias(fp), F.col("component").alias(component))


def name_groups(nodes: DataFrame, groups: DataFrame, key: str) -> DataFrame:
    """(key, n, component): the least ``least_id`` of each node's group; ``groups`` names the roots of linked nodes."""
    rooted = written(nodes.join(groups, key, "left").select(key, "least_id", "n", F.coalesce("root", key).alias("root")), "rooted")
    named = written(rooted.groupBy("root").agg(F.min("least_id").alias("component"), F.count("*").alias("n")), "named")
    return spread_join(rooted.select("root", key, F.col("n").alias("rows")), named, "root", rooted.count()).select(key, F.col("rows").alias("n"), "component")
