"""Line dedup: winnowing over line hashes.

A document is its sequence of non-blank lines.  For every line the shortest
window of at least ``min_words`` words that begins there, and the one that ends
there, selects its least line hash (of equal ones the last).  The selected
lines are the document's fingerprints: far fewer than its lines, and yet any
run of ``min_words`` words holds a window whole, whose minimum is the same
wherever the run stands.

Positions are joined by fingerprint; those that stand alone go no further.  A
fingerprint that stands in several places brings the windows which selected it.
Places that agree on a window are true repeats, the first of them is the
original, and from each later one the match is extended line by line in both
directions as far as it agrees with the original.  So a list of places holds
one row a place, and no pairs, however many documents share a passage.

Exactly: **a line goes if it lies in a run of at least min_words words that
also stands at an earlier place, and the two places do not overlap.**  (Every
line of such a run lies in a window inside the run: in that which begins at it
or, near the run's end, in that which ends there.)
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestbag.llm.arrow import as_bytes, by_size, own_name, pieces
from nestbag.llm.components import spread_join
from nestbag.storage import written


def line_units(raw: bytes) -> tuple[list[bytes], list[int], list[int]]:
    """Lines of a text, the numbers of its non-blank lines, and their word counts."""
    lines = raw.split(b"\n")
    counts = [len(x.split()) for x in lines]
    at = [i for i, n in enumerate(counts) if n]
    return lines, at, [counts[i] for i in at]


def windows(counts: list[int], min_words: int) -> list[tuple[int, int]]:
    """[first, last] of the shortest windows of ``min_words`` words or more that begin or end at each line."""
    n, spans = len(counts), set()
    end, total = 0, 0
    for a in range(n):
        while end < n and total < min_words:
            total += counts[end]
            end += 1
        if total < min_words:
            break
        spans.add((a, end - 1))
        total -= counts[a]
    start, total = n - 1, 0
    for b in range(n - 1, -1, -1):
        while start >= 0 and total < min_words:
            total += counts[start]
            start -= 1
        if total < min_words:
            break
        spans.add((start + 1, b))
        total -= counts[b]
    return sorted(spans)


def winnow(hashes: np.ndarray, counts: list[int], min_words: int) -> dict[int, list[tuple[int, int]]]:
    """The selected lines, each with the windows that selected it."""
    out: dict[int, list[tuple[int, int]]] = {}
    spans = windows(counts, min_words)
    for a, b in spans:
        own = hashes[a : b + 1]
        out.setdefault(b - int(np.argmin(own[::-1])), []).append((a, b))
    return out


def _around(spans: list[tuple[int, int]], counts: list[int], min_words: int) -> tuple[int, int]:
    """[first, last] line of the windows ``spans`` and of about ``min_words`` words before and behind them."""
    first, last = min(a for a, _ in spans), max(b for _, b in spans)
    words = 0
    while first and words < min_words:
        first -= 1
        words += counts[first]
    words = 0
    while last + 1 < len(counts) and words < min_words:
        last += 1
        words += counts[last]
    return first, last


_WINDOW = pa.struct([("around", pa.int64()), ("i", pa.int32()), ("j", pa.int32())])


def fingerprints(docs: DataFrame, id_col: str, text_col: str, min_words: int) -> DataFrame:
    """(finger, id, text_hash, hashes, rows, windows): one row for each selected line of each document.

    ``hashes`` and ``rows`` (line numbers from 0) are those of the line's
    surroundings, which reach about ``min_words`` words beyond its windows;
    ``windows`` are the windows that selected it: hash of the window's lines,
    first and last position in ``hashes``.
    """
    kind = docs.schema[id_col].dataType
    window = T.StructType([T.StructField("around", T.LongType()), T.StructField("i", T.IntegerType()), T.StructField("j", T.IntegerType())])
    schema = T.StructType(
        [
            T.StructField("finger", T.LongType()),
            T.StructField("id", kind),
            T.StructField("text_hash", T.LongType()),
            T.StructField("hashes", T.ArrayType(T.LongType())),
            T.StructField("rows", T.ArrayType(T.IntegerType())),
            T.StructField("windows", T.ArrayType(window)),
        ]
    )

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        h = xxhash.xxh64_intdigest
        for batch in pieces(batches):
            texts = as_bytes(batch.column(1))
            for start, stop in by_size(texts, 2 << 20):
                owner, finger, hashes, rows, found = [], [], [], [], []
                for n in range(start, stop):
                    lines, at, counts = line_units(texts[n])
                    if sum(counts) < min_words:
                        continue
                    own = np.array([h(lines[x].strip(), 3) for x in at], np.uint64)
                    signed = own.view(np.int64)
                    for line, spans in winnow(own, counts, min_words).items():
                        a, b = _around(spans, counts, min_words)
                        owner.append(n)
                        finger.append(int(signed[line]))
                        hashes.append(signed[a : b + 1])
                        rows.append(at[a : b + 1])
                        found.append([{"around": xxhash.xxh64_intdigest(own[x : y + 1].tobytes(), 11) - (1 << 63), "i": x - a, "j": y - a} for x, y in spans])
                take = pa.array(owner, pa.int32())
                columns = [pa.array(finger, pa.int64()), batch.column(0).take(take), batch.column(2).take(take), pa.array(hashes, pa.list_(pa.int64())), pa.array(rows, pa.list_(pa.int32())), pa.array(found, pa.list_(_WINDOW))]
                yield pa.RecordBatch.from_arrays(columns, names=schema.names)

    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.xxhash64(text_col).alias("text_hash")).mapInArrow(run, schema)


def _agreeing(x: Column, y: Column) -> Column:
    """Length of the longest common beginning of two arrays."""
    differ = F.array_position(F.zip_with(x, y, lambda p, q: ~p.eqNullSafe(q)), True)
    return F.when(differ > 0, differ - 1).otherwise(F.size(x)).cast("int")


def repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", *, min_words: int = 50) -> DataFrame:
    """(id, text_hash, spans): for each document with later repeats, the [first, last] lines to delete."""
    prints = written(fingerprints(docs, id_col, text_col, min_words), "fingerprints")
    n_prints, n_windows = prints.agg(F.count("*"), F.coalesce(F.sum(F.size("windows")), F.lit(0))).first()
    again = prints.groupBy("finger").agg(F.count("*").alias("n")).where("n > 1")
    places = spread_join(prints, again, "finger", n_prints).select("finger", "id", "text_hash", "hashes", "rows", F.explode("windows").alias("w"))
    places = places.select(F.struct("finger", "w.around").alias("window"), "id", "text_hash", "hashes", "rows", "w.i", "w.j")
    place = F.struct(F.col("id").isNotNull().alias("named"), "id", "text_hash", F.get("rows", "i").alias("a"), F.get("rows", "j").alias("b"), "i", "j", "hashes")
    first = places.groupBy("window").agg(F.min(place).alias("first"), F.max(place).alias("last"), F.count("*").alias("n")).where("first <> last").drop("last")
    both = spread_join(places, first, "window", n_windows)
    same = F.col("id").eqNullSafe(F.col("first.id")) & (F.col("text_hash") == F.col("first.text_hash"))
    later = both.where(~same | (F.get("rows", "i") > F.col("first.b")))
    # Extension stays out of a document's own first place: windows cover such repeats alone.
    here, there = F.col("hashes"), F.col("first.hashes")
    right = _agreeing(F.slice(here, F.col("j") + 2, F.size(here)), F.slice(there, F.col("first.j") + 2, F.size(there)))
    left = _agreeing(F.reverse(F.slice(here, 1, F.col("i"))), F.reverse(F.slice(there, 1, F.col("first.i"))))
    a = F.get("rows", F.col("i") - F.when(same, 0).otherwise(left))
    b = F.get("rows", F.col("j") + F.when(same, 0).otherwise(right))
    return later.select("id", "text_hash", F.struct(a.alias("a"), b.alias("b")).alias("span")).groupBy("id", "text_hash").agg(F.collect_set("span").alias("spans"))


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", *, min_words: int = 50, n_lines_col: str = "n_lines", n_removed_col: str = "n_removed") -> DataFrame:
    """All columns of ``docs``, the text without its repeated lines, and ``n_lines``, ``n_removed`` (long; the names may be given).

    Places are ordered by id (null first), then by hash of the text, then by
    line; the first place of a run stays whole, later ones in the same or other
    documents go with their line ends.  Lines are compared without surrounding
    white space; blank lines are neither compared nor removed.  Rows with equal
    id and text are one document and share its result.  A null text stays null
    and has no lines; an empty text has none either; texts of any length are
    read whole.  ``n_lines`` counts non-blank lines.  Columns of ``docs`` with
    the two names are replaced; other names of any kind are kept.  An empty
    table gives an empty result.
    """
    kept = [c for c in docs.columns if c not in (n_lines_col, n_removed_col)]
    spans, lines, cut, gone_id, gone_hash = (own_name([*docs.columns, n_lines_col, n_removed_col], x) for x in ("spans", "lines", "cut", "gone_id", "gone_hash"))
    gone = repeats(docs, id_col, text_col, min_words=min_words).select(F.col("id").alias(gone_id), F.col("text_hash").alias(gone_hash), F.col("spans").alias(spans))
    joined = docs.select(kept).join(gone, F.col(id_col).eqNullSafe(F.col(gone_id)) & (F.xxhash64(text_col) == F.col(gone_hash)), "left").select(*kept, spans)
    split = joined.withColumn(lines, F.split(text_col, "\n", -1))
    worded = "[^\\x20\\x09-\\x0D]"
    numbers = F.array_distinct(F.flatten(F.transform(spans, lambda s: F.sequence(s["a"], s["b"]))))
    marked = split.withColumn(cut, F.filter(numbers, lambda i: F.get(lines, i).rlike(worded)))
    left = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), F.col(cut))
    text = F.when(F.col(cut).isNull(), F.col(text_col)).otherwise(F.array_join(F.transform(left, lambda i: F.get(lines, i)), "\n"))
    n_lines = F.coalesce(F.size(F.filter(lines, lambda x: x.rlike(worded))), F.lit(0))
    return marked.select(
        *(text.alias(c) if c == text_col else F.col(c) for c in kept),
        F.when(F.col(text_col).isNull(), F.lit(0)).otherwise(n_lines).cast("long").alias(n_lines_col),
        F.when(F.col(cut).isNull(), F.lit(0)).otherwise(F.size(cut)).cast("long").alias(n_removed_col),
    )
