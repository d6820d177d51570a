"""Harmonic packing of tokenised documents into sequences of fixed capacity.

Lengths are parted into reciprocal-capacity classes: class k holds pieces of
(C / (k + 1), C / k] tokens and a sequence takes exactly k of them, so workers
fill their sequences without asking each other.  Class 1 is the full chunk of
a long document.  A remainder that lies well below C / k would waste its share
of the sequence; it is cut into a piece of exactly C / (k + 1) and a rest, which
is classed in turn.  The last class (pieces up to C / last) is filled one piece
after the other and cut at the sequence's end, as in the classic scheme.

Each worker keeps at most one open sequence a class.  What is still open at
its end meets the other workers' in groups of 64: classes are filled again, and
the last pieces are strung together and cut into sequences whose lengths are
the capacity or powers of two, which need no padding.
"""

from __future__ import annotations

import json
import struct
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestbag.llm.arrow import as_bytes, by_size, give_back, kept, own_name, pieces
from nestbag.storage import written

LAST_CLASS = 64
WORKERS_IN_GROUP = 64


def vocabulary_path(name: str = "word_bpe_49k.json") -> str:
    from nestbag import _tokenizer_assets

    return _tokenizer_assets.path(name)


_PIECE = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")


def _byte_letters() -> dict[int, int]:
    """The byte-level alphabet: printable Latin-1 stands for itself, other bytes for letters from U+0100 on."""
    plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b]
    rest = [b for b in range(256) if b not in plain]
    return {b: 256 + i for i, b in enumerate(rest)}


class WordTokenizer:
    """Ids of whole texts, word by word.

    The tokenizer never joins across white space and lower-cases, so a text's
    ids are those of its words in turn; each distinct word is encoded once and
    remembered (two generations of ``remember`` words).  Words of Latin letters
    are split and mapped to bytes here and go straight to the tokenizer's
    model; all others take its whole path.  Texts with the opening of a special
    token are not lower-cased beforehand.
    """

    def __init__(self, path: str, remember: int = 500_000):
        from tokenizers import Tokenizer

        self.tokenizer, self.remember = Tokenizer.from_file(path), remember
        self.model = self.tokenizer.model
        pattern = str(json.load(open(path))["pre_tokenizer"])
        self.direct = "'s|'t|'re|'ve|'m|'ll|'d|[\\\\p{L}]+|[\\\\p{N}]|[^\\\\s\\\\p{L}\\\\p{N}]+" in pattern  # else the model is not the one that _PIECE is for
        self.letters = _byte_letters()
        self.known: dict[bytes, bytes] = {}
        self.older: dict[bytes, bytes] = {}
        self.pieces: dict[str, bytes] = {}

    def _word(self, raw: bytes) -> bytes:
        word = raw.decode("utf-8", "replace")
        if not self.direct or b"<|" in raw or max(word) > "\u017f" or "\u0130" in word:
            return np.array(self.tokenizer.encode(word, add_special_tokens=False).ids, "<u4").tobytes()
        out = []
        for piece in _PIECE.findall(word.lower()):
            ids = self.pieces.get(piece)
            if ids is None:
                got = self.model.tokenize(piece.encode().decode("latin-1").translate(self.letters))
                ids = self.pieces[piece] = struct.pack(f"<{len(got)}I", *(t.id for t in got))
            out.append(ids)
        return b"".join(out)

    def encode(self, texts: list[bytes], end_id: int) -> list[bytes]:
        """Little-endian 32-bit ids of each text, with ``end_id`` behind."""
        split = [(raw if b"<|" in raw else raw.lower()).split() for raw in texts]
        if len(self.known) > self.remember:
            self.older, self.known = self.known, {}
        if len(self.pieces) > self.remember:
            self.pieces = {}
        known, older = self.known, self.older
        for w in {w for words in split for w in words}:
            if w not in known:
                known[w] = older[w] if w in older else self._word(w)
        end = struct.pack("<I", end_id)
        return [b"".join(map(known.__getitem__, words)) + end for words in split]


def _tokenizer(path: str) -> WordTokenizer:
    return kept(path, lambda: WordTokenizer(path))


def pieces_of(n: int, capacity: int, slack: int, last: int = LAST_CLASS) -> list[tuple[int, int, int]]:
    """(class, start, length) of the pieces of a document of ``n`` tokens; class ``last`` is the small one."""
    out, start = [], 0
    while n - start >= capacity:
        out.append((1, start, capacity))
        start += capacity
    while start < n:
        r = n - start
        k = capacity // r
        if k >= last:
            out.append((last, start, r))
            break
        if capacity // k - r <= slack // k:
            out.append((k, start, r))
            break
        head = capacity // (k + 1)
        out.append((min(k + 1, last), start, head))
        start += head
    return out


class _Filler:
    """Open sequences, one a class.  Pieces are (id, start, ids, tokens); full sequences come out as rows
    (id, start, ids, tokens, sequence, offset)."""

    def __init__(self, capacity: int, last: int, first_number: int):
        self.room, self.last, self.number = 4 * capacity, last, first_number
        self.open: dict[int, list[tuple]] = {}
        self.small_bytes = 0

    def add(self, k: int, owner, start: int, ids: bytes, tokens: int) -> Iterator[tuple]:
        held = self.open.setdefault(k, [])
        if k < self.last:
            held.append((owner, start, ids, tokens))
            if len(held) == k:
                yield from self.close(self.open.pop(k))
            return
        while ids:
            here, ids = ids[: self.room - self.small_bytes], ids[self.room - self.small_bytes :]
            held.append((owner, start, here, tokens))
            start += len(here) // 4
            self.small_bytes += len(here)
            if self.small_bytes == self.room:
                yield from self.close(held)
                held = self.open[k] = []
                self.small_bytes = 0

    def close(self, held: list[tuple]) -> Iterator[tuple]:
        offset, sequence = 0, self.number
        self.number += 2
        for owner, start, ids, tokens in held:
            yield owner, start, ids, tokens, sequence, offset
            offset += len(ids) // 4

    def strung(self) -> Iterator[tuple]:
        """Whatever is open, in class order, cut into sequences of the capacity and then of powers of two."""
        pieces = [x for k in sorted(self.open) for x in self.open[k]]
        total = sum(len(x[2]) for x in pieces) // 4
        sizes = [self.room // 4] * (total // (self.room // 4))
        rest = total % (self.room // 4)
        sizes += [1 << i for i in range(rest.bit_length() - 1, -1, -1) if rest >> i & 1]
        at = 0
        for size in sizes:
            need, held = 4 * size, []
            while need:
                owner, start, ids, tokens = pieces[at]
                held.append((owner, start, ids[:need], tokens))
                if len(ids) > need:
                    pieces[at] = (owner, start + need // 4, ids[need:], tokens)
                    need = 0
                else:
                    need -= len(ids)
                    at += 1
            yield from self.close(held)


def _schema(id_col: str, kind: T.DataType, *more: tuple[str, T.DataType]) -> T.StructType:
    fields = [(id_col, kind), ("start", T.LongType()), ("ids", T.BinaryType()), ("doc_tokens", T.LongType()), *more]
    return T.StructType([T.StructField(n, t) for n, t in fields])


def _batch(rows: list[tuple], kinds: list[pa.DataType], names: list[str]) -> pa.RecordBatch:
    columns = list(zip(*rows)) if rows else [()] * len(kinds)
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], names=names)


def pack_documents(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    *,
    capacity: int = 4096,
    tokenizer_path: str | None = None,
    end_id: int = 2,
    slack: int | None = None,
    last: int = LAST_CLASS,
) -> DataFrame:
    """Pieces of packed sequences: (id_col, start, ids binary, doc_tokens, length, sequence_id, offset).

    ``ids`` are little-endian unsigned 32-bit; ``start`` counts the document's
    ids before the piece, ``offset`` the ids before it in its sequence.  Every
    id of every document lies in exactly one piece.  A sequence wastes at most
    ``slack`` tokens (capacity / 128 unless given).  Null and empty texts are
    the end id alone.  Null and repeated ids and rows are packed like others;
    further columns are not read.  An empty table gives no pieces.  An output
    column that would be called like ``id_col`` gets an underscore behind.
    """
    path = tokenizer_path or vocabulary_path()
    spare = capacity // 128 if slack is None else slack
    kind = docs.schema[id_col].dataType
    first = _schema("id", kind, ("sequence_id", T.LongType()), ("offset", T.LongType()), ("worker", T.IntegerType()), ("class", T.IntegerType()), ("turn", T.LongType()))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker = TaskContext.get().partitionId()
        fill = _Filler(capacity, last, worker << 33)
        kinds = None
        for batch in pieces(batches):
            kinds = [batch.schema.field(0).type, pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64()]
            owners, texts = batch.column(0).to_pylist(), as_bytes(batch.column(1))
            for a, b in by_size(texts):
                rows = []
                for owner, ids in zip(owners[a:b], _tokenizer(path).encode(texts[a:b], end_id)):
                    n = len(ids) // 4
                    for k, start, length in pieces_of(n, capacity, spare, last):
                        rows += [(*x, worker, 0, 0) for x in fill.add(k, owner, start, ids[4 * start : 4 * (start + length)], n)]
                yield _batch(rows, kinds, first.names)
        if kinds:
            rows = [(owner, start, ids, n, None, None, worker, k, i) for k, held in fill.open.items() for i, (owner, start, ids, n) in enumerate(held)]
            yield _batch(rows, kinds, first.names)

    packed = written(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, first), "packing")
    second = _schema("id", kind, ("sequence_id", T.LongType()), ("offset", T.LongType()))

    def refill(table: pa.Table) -> pa.Table:
        give_back()
        table = table.sort_by([("class", "ascending"), ("worker", "ascending"), ("turn", "ascending")])
        fill = _Filler(capacity, last, (table.column("worker")[0].as_py() // WORKERS_IN_GROUP << 33) + 1)
        rows = []
        for owner, start, ids, n, k in zip(*(table.column(c).to_pylist() for c in ("id", "start", "ids", "doc_tokens", "class"))):
            rows += fill.add(k, owner, start, ids, n)
        rows += fill.strung()
        kinds = [table.schema.field("id").type, pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.int64()]
        return pa.Table.from_batches([_batch(rows, kinds, second.names)])

    left = packed.where("sequence_id is null").withColumn("_group", (F.col("worker") / WORKERS_IN_GROUP).cast("int"))
    refilled = left.groupBy("_group").applyInArrow(refill, second)
    whole = packed.where("sequence_id is not null").select(*second.names)
    out = {"start": F.col("start"), "ids": F.col("ids"), "doc_tokens": F.col("doc_tokens"), "length": (F.length("ids") / 4).cast("long"), "sequence_id": F.col("sequence_id"), "offset": F.col("offset")}
    return whole.unionByName(refilled).select(F.col("id").alias(id_col), *(c.alias(own_name([id_col], n)) for n, c in out.items()))
