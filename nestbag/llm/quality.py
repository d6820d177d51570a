"""Quality classifier: Bradley-Terry pairwise ranking.

A document's strength is linear in features of its text.  Of a good and a bad
document the good one should win with probability sigmoid(difference), so the
weights come from logistic loss on feature differences over preference pairs.
The decision threshold is a quantile of the training scores: the share of
rejected labels.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestbag.llm.arrow import as_bytes, pieces

FEATURES = (
    "log words", "mean word length", "upper-case share", "symbol share", "exclamation share", "bar words", "vocabulary",
    "repeated neighbours", "digit share", "lines a word", "distinct lines", "stops a word", "short words", "commonest word", "other letters",
)

_CLASSES = np.zeros((256, 7))
for _b in range(256):
    _c = chr(_b)
    _CLASSES[_b] = [
        65 <= _b <= 90,
        97 <= _b <= 122 or 65 <= _b <= 90 or _b >= 128,
        _c in "*$%&#|@^~<>{}[]\\/=+_`",
        _c in "!?",
        48 <= _b <= 57,
        _c == ".",
        _b >= 128,
    ]


def features(raw: bytes) -> list[float]:
    """One row of FEATURES for a whole text; an empty text has zeros."""
    words = raw.split()
    n = len(words)
    if not n:
        return [0.0] * len(FEATURES)
    upper, letters, symbols, marks, digits, stops, high = (np.bincount(np.frombuffer(raw, np.uint8), minlength=256) @ _CLASSES).tolist()
    size = len(raw)
    counts = Counter(words)
    lines = raw.split(b"\n")
    return [
        float(np.log1p(n)) / 8,
        min(sum(map(len, words)) / n, 40) / 10,
        upper / max(letters, 1),
        symbols / size,
        marks / size,
        counts.get(b"|", 0) / n,
        float(np.log1p(len(counts)) / np.log1p(n)),
        sum(a == b for a, b in zip(words, words[1:])) / n,
        digits / size,
        len(lines) / n,
        len(set(lines)) / len(lines),
        stops / n,
        sum(len(w) < 4 for w in words) / n,
        max(counts.values()) / n,
        high / size,
    ]


@dataclass(frozen=True)
class Ranker:
    """score = sigmoid(strength - threshold), strength = weights . (features - mean) / scale."""

    mean: tuple[float, ...]
    scale: tuple[float, ...]
    weights: tuple[float, ...]
    threshold: float

    def strength(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - np.array(self.mean)) / np.array(self.scale), -8, 8) @ np.array(self.weights)

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.strength(x) - self.threshold, -40, 40)))


def bradley_terry(x: np.ndarray, y: np.ndarray, *, pairs_each: int = 20, penalty: float = 1e-3, seed: int = 5) -> Ranker:
    """Weights from preference pairs: every row meets ``pairs_each`` drawn rows of the other label.

    With fewer than one row of either label all scores are 0.5 and everything
    is accepted.
    """
    d = len(FEATURES)
    good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    if not len(good) or not len(bad):
        return Ranker((0.0,) * d, (1.0,) * d, (0.0,) * d, 0.0)
    mean, scale = x.mean(0), np.maximum(x.std(0), 1e-3)
    z = np.clip((x - mean) / scale, -8, 8)
    rng = np.random.default_rng(seed)
    win = np.concatenate((np.repeat(good, pairs_each), rng.choice(good, len(bad) * pairs_each)))
    lose = np.concatenate((rng.choice(bad, len(good) * pairs_each), np.repeat(bad, pairs_each)))
    diff = z[win] - z[lose]
    w = np.zeros(d)
    for _ in range(25):  # Newton steps on the logistic loss of differences
        p = 1 / (1 + np.exp(-np.clip(diff @ w, -40, 40)))
        gradient = diff.T @ (p - 1) / len(diff) + penalty * w
        hessian = (diff * (p * (1 - p))[:, None]).T @ diff / len(diff) + penalty * np.eye(d)
        step = np.linalg.solve(hessian, gradient)
        w -= step
        if np.abs(step).max() < 1e-6:
            break
    s = np.sort(z @ w)
    cut = len(bad)  # so many of the labelled rows are to be rejected
    return Ranker(tuple(mean.tolist()), tuple(scale.tolist()), tuple(w.tolist()), float((s[cut - 1] + s[cut]) / 2))


def held_out(id_col: str = "doc_id") -> Column:
    """Rows kept from training: crc32 of the id as text, modulo 3, is 1."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 3 == 1, F.lit(False))


def fit_ranker(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", *, max_rows: int = 20_000, **options) -> Ranker:
    """Fit on at most ``max_rows`` labelled rows outside the held-out third.

    The rows are those whose ids hash lowest, so the sample is the same in
    every run.  Null labels and null ids are skipped; an id labelled twice
    counts twice, and of the rows of one id that with the least text hash
    counts.  The sample (an id and a label a row) bounds what is broadcast and
    what reaches the driver.  Other columns of either table are not read; with
    no usable label of either kind every score is 0.5.
    """
    marks = labels.select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("label"))
    rows = marks.where(F.col("id").isNotNull() & F.col("label").isin(0, 1) & ~held_out("id"))
    sample = rows.orderBy(F.xxhash64("id"), "id", "label").limit(max_rows)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            x = [features(t) for t in as_bytes(batch.column(1))]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(x, pa.list_(pa.float64()))], names=["label", "x"])

    asked = F.broadcast(sample.select("id").distinct())
    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(asked, "id", "left_semi")
    one = texts.groupBy("id").agg(F.min(F.struct(F.xxhash64("text").alias("hash"), "text")).alias("least"))
    got = one.join(F.broadcast(sample), "id").select("label", "least.text").mapInArrow(run, "label int, x array<double>").toArrow()
    x = np.array(got.column("x").to_pylist(), dtype=float).reshape(-1, len(FEATURES))
    y = got.column("label").to_numpy()
    order = np.lexsort((*x.T, y))  # arrival order must not matter
    return bradley_terry(x[order], y[order], **options)


def score_documents(docs: DataFrame, ranker: Ranker, text_col: str = "text", *, score_col: str = "score", predicted_col: str = "predicted") -> DataFrame:
    """All columns of ``docs`` and ``score_col`` (double in 0 to 1), ``predicted_col`` (int).

    Columns of ``docs`` with these names are replaced.  Null texts count as
    empty; empty texts get the score of all-zero features.  A score of 0.5
    counts as accepted.  Row order, other columns and repeated rows are kept; an
    empty table gives an empty result.
    """
    kept = [c for c in docs.columns if c not in (score_col, predicted_col)]
    schema = T.StructType([*(docs.schema[c] for c in kept), T.StructField(score_col, T.DoubleType()), T.StructField(predicted_col, T.IntegerType())])
    at = kept.index(text_col)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            texts = as_bytes(batch.column(at))
            score = ranker.score(np.array([features(t) for t in texts]).reshape(-1, len(FEATURES)))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(score), pa.array((score >= 0.5).astype(np.int32))], names=schema.names)

    return docs.select(kept).mapInArrow(run, schema)
