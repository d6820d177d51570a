"""The pipeline's stages one after another, and whole."""

import corpus_pipeline as P
from pyspark.sql import functions as F

from nestbag.storage import written


def test_stages_keep_columns_and_take_effect(spark):
    d = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    labels = spark.read.parquet(f"{d}/labels.parquet")
    kept = [docs]
    for name, stage in P.STAGES[:-1]:
        out = written(stage(spark, kept[-1], d), "test")
        assert out.columns == docs.columns, name
        kept.append(out)
    q, lines, near, mixed = kept[1:]
    judged = q.join(labels, "doc_id")
    assert judged.where("quality = 0").count() <= 0.05 * labels.where("quality = 0").count()
    assert judged.where("quality = 1").count() >= 0.97 * docs.join(labels, "doc_id").where("quality = 1").count()
    assert lines.count() <= q.count() and lines.where("text = ''").count() == 0
    long = lines.select(F.explode(F.split("text", "\n")).alias("l")).where(F.size(F.split(F.trim("l"), "\\s+")) >= 50)
    assert long.groupBy(F.trim("l")).count().where("count > 1").count() == 0
    assert near.count() == near.select("doc_id").distinct().count() <= lines.count()
    assert near.join(lines, "doc_id", "left_anti").count() == 0
    sizes = near.groupBy("source").count().count()
    assert mixed.select("source").distinct().count() == sizes
    packed = P.STAGES[-1][1](spark, mixed, d)
    assert packed.select("doc_id").distinct().count() == mixed.select("doc_id").distinct().count()
    assert packed.agg(F.max("length")).first()[0] <= 4096


def test_run_is_the_composition(spark):
    rows = P.run(spark, "/root/testdata/sf0.001")
    assert rows.count() > 0 and {"doc_id", "start", "length", "sequence_id", "offset"} <= set(rows.columns)
    assert P.ORACLE_SQL is None and [n for n, _ in P.STAGES][0] == "quality classifier"


def test_stages_take_nulls_repeats_and_nothing(spark):
    kind = "doc_id long, text string, lang string, source string, n_chars long"
    text = " ".join(f"w{i}" for i in range(80))
    rows = [(1, text, "en", "a", 9), (1, text, "en", "a", 9), (2, text, None, None, None), (None, text, "en", "a", 1), (None, "quite another text here", None, "b", 1), (3, None, None, None, None), (4, "", "en", "b", 0), (5, "words " * 20_000, "en", "b", 1)]
    some, none = spark.createDataFrame(rows, kind), spark.createDataFrame([], kind)
    d = "/root/testdata/sf0.001"
    for docs in (some, none):
        for name, stage in P.STAGES:
            out = stage(spark, docs, d)
            assert out.count() == 0 if docs is none else out.count() > 0, name
    near = P.near_duplicate_stage(spark, some, d).collect()
    assert sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in near) == [(False, 1), (False, 3), (False, 5), (True, 0)]
    assert next(r["text"] for r in near if r["doc_id"] is None) == "quite another text here"


def test_stages_keep_columns_of_any_name(spark):
    names = ["predicted", "score", "n_lines", "n_removed", "spans", "wanted", "text_hash", "copies", "copy", "taken", "_id", "_hash", "key"]
    kind = "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"{n} string" for n in names)
    text = "\n".join(" ".join(f"w{i}x{j}" for i in range(30)) for j in range(3))
    docs = spark.createDataFrame([(i, text if i < 3 else text.replace("w", "v"), "en", "a", 1, *names) for i in range(5)], kind)
    for name, stage in P.STAGES[:-1]:
        out = stage(spark, docs, "/root/testdata/sf0.001")
        assert out.columns == docs.columns and out.count() > 0, name
        assert all([r[n] for n in names] == names for r in out.collect()), name


def test_mixing_tells_sources_apart(spark):
    kind = "doc_id long, text string, lang string, source string, n_chars long"
    docs = spark.createDataFrame([(1, "a b c", "en", "x", 5), (1, "a b c", "en", "y", 5), (1, "a b c", "en", None, 5), (2, "", "en", "x", 0)], kind)
    got = P.mixing_stage(spark, docs, "")
    assert {r["source"] for r in got.where("doc_id = 1").collect()} == {"x", "y", None}


def test_worker_memory_lasts_one_stage(monkeypatch):
    from nestbag.llm import arrow

    monkeypatch.setattr(arrow, "_KEPT", {})
    monkeypatch.setattr(arrow, "_stage", lambda: 1)
    made = arrow.kept("x", list)
    assert list(arrow.pieces([])) == [] and arrow.kept("x", list) is made
    monkeypatch.setattr(arrow, "_stage", lambda: 2)
    assert list(arrow.pieces([])) == [] and arrow._KEPT == {}
    assert arrow.kept("x", list) is not made
