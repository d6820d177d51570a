"""Near copies by exact shingle similarity, against brute force."""

import random

import corpus_pipeline as P
import numpy as np
import pytest

from nestbag.llm import shingles

KIND = "doc_id long, text string, lang string, source string, n_chars long"


def sets_of(text):
    w = text.split()
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)}


def jaccard(a, b):
    return len(sets_of(a) & sets_of(b)) / len(sets_of(a) | sets_of(b))


def edited(rng, words, changes):
    w = list(words)
    for at in rng.sample(range(len(w)), changes):
        w[at] = "x%d" % rng.randrange(10**9)
    return " ".join(w)


def staged(spark, texts):
    docs = spark.createDataFrame([(i, t, "en", "a", len(t)) for i, t in enumerate(texts)], KIND).repartition(4)
    return {r["doc_id"] for r in P.near_duplicate_stage(spark, docs, "").collect()}


def planted(low, high, count, seed):
    """Texts 2i and 2i + 1 of a similarity in [low, high), other pairs unlike."""
    rng, out = random.Random(seed), []
    while len(out) < 2 * count:
        w = ["w%d" % rng.randrange(5000) for _ in range(240)]
        other = edited(rng, w, rng.randrange(2, 14))
        if low <= jaccard(" ".join(w), other) < high:
            out += [" ".join(w), other]
    return out


def test_pipeline_finds_every_pair_at_the_threshold(spark):
    kept = staged(spark, planted(0.8, 0.83, 300, 1))
    assert kept == set(range(0, 600, 2))


def test_pipeline_keeps_documents_below_the_threshold(spark):
    kept = staged(spark, planted(0.6, 0.8, 300, 2))
    assert kept == set(range(600))


@pytest.mark.parametrize("in_part", [shingles.IN_PART, 2000])
def test_near_copies_equal_brute_force(spark, in_part):
    """A large group of chained copies on shared boilerplate; also with blocks cut into many parts."""
    rng = random.Random(3)
    frame = ["f%d" % i for i in range(60)]
    texts = []
    for _ in range(12):
        w = frame + ["w%d" % rng.randrange(5000) for _ in range(40 + rng.randrange(60))]
        for _ in range(8):
            texts.append(" ".join(w))
            w = edited(rng, w, rng.randrange(1, 4)).split()
    root = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if jaccard(texts[i], texts[j]) >= 0.8 and root[i] != root[j]:
                a, b = sorted((root[i], root[j]))
                root = [a if r == b else r for r in root]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    got = {r["doc_id"]: r["component"] for r in shingles.near_copies(docs, in_part=in_part).collect()}
    assert [got[i] for i in range(len(texts))] == root
    assert 12 <= len(set(root)) < len(texts) - 20


def test_blocks_of_unlike_documents_are_not_sent_to_all_their_parts(spark, monkeypatch):
    """Documents of many sizes chained by one passage: each meets those of similar sizes, and copies are found."""
    rng = random.Random(4)
    passage = ["p%d" % i for i in range(60)]
    texts = [" ".join(passage + ["w%d" % rng.randrange(10**9) for _ in range(int(60 * 1.02**i))]) for i in range(200)]
    texts += [edited(rng, t.split(), 2) for t in texts[::20]]
    monkeypatch.setattr(shingles, "SHORT", 4)
    monkeypatch.setattr(shingles, "COMMON", 0)
    sent, check = [], shingles._links
    monkeypatch.setattr(shingles, "_links", lambda rows, *more: (sent.append(rows.count()), check(rows, *more))[1])
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    got = {r["doc_id"]: r["component"] for r in shingles.near_copies(docs, in_part=4000).collect()}
    assert got == {i: 20 * (i - 200) if i >= 200 else i for i in range(210)}
    parts = sum(len(sets_of(t)) for t in texts) // 4000
    assert parts > 20 and sent[0] < 210 * parts / 4


def test_fingerprints_bring_near_copies_together_and_the_check_parts_others(spark, monkeypatch):
    """Without any list, copies within three bits are found by the index alone; a group's members are still measured."""
    rng = random.Random(6)
    texts = []
    for _ in range(40):
        w = ["w%d" % rng.randrange(10**6) for _ in range(1000)]
        texts += [" ".join(w), " ".join(w[:-1] + ["x"])]
    monkeypatch.setattr(shingles, "_chained", lambda lists, *more: lists.where("false").selectExpr("node AS a", "near AS b"))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    got = {r["doc_id"]: r["component"] for r in shingles.near_copies(docs).collect()}
    assert got == {i: i - i % 2 for i in range(80)}
    monkeypatch.setattr(shingles, "fingerprints", lambda hashes, n: np.zeros((n, 8), np.uint8))  # all in one group
    assert {r["doc_id"]: r["component"] for r in shingles.near_copies(docs).collect()} == got
