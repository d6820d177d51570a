"""The corpus pipeline: documents that are good, not repeated, mixed to weights and packed.

Each stage takes the documents its predecessor kept and returns those it keeps,
with the columns of ``documents``; the last returns packed pieces.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestbag.llm import linededup, mixing, packing, quality, shingles
from nestbag.llm.arrow import own_name
from nestbag.storage import written

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose pairwise-ranking score is 0.5 or more (a tie with the threshold stays).

    Every row is judged by its own text: null and empty texts by their zero
    features, repeated rows alike.  Null ids take no part in fitting and are
    judged like others.  Without usable labels everything stays; an empty table
    stays empty.
    """
    ranker = quality.fit_ranker(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    score = own_name(docs.columns, "predicted")
    return quality.score_documents(docs, ranker, predicted_col=score, score_col=own_name(docs.columns, "score")).where(F.col(score) == 1).select(*docs.columns)


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later repeats of runs of 50 words or more are cut out; documents of which nothing is left go.

    Places are in the order of id (null first), hash of the text and line; rows
    equal in id and text share their result.  Null, empty and blank texts have
    no lines and stay.  ``n_chars`` is counted anew where lines went.
    """
    lines, removed = (own_name(docs.columns, x) for x in ("n_lines", "n_removed"))
    cut = linededup.dedup_lines(docs, min_words=50, n_lines_col=lines, n_removed_col=removed)
    left = cut.where((F.col(removed) == 0) | (F.col(removed) < F.col(lines)))
    return left.withColumn("n_chars", F.when(F.col(removed) > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*docs.columns)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: Jaccard similarity of five-word shingles at least 0.8.

    SimHash fingerprints in an inverted index over their bytes give candidate
    groups, shingle lists the pairs that fingerprints can't guarantee; every
    link is checked exactly.

    The one with the smallest id stays, null ids last; among rows of one id the
    one whose text hashes lowest, and of rows equal in both one.  Documents
    without a word (null, empty, blank) are copies of each other.
    """
    wanted, hash_ = (own_name(docs.columns, x) for x in ("wanted", "text_hash"))
    key = F.struct(F.col("doc_id").isNull().alias("unnamed"), F.col("doc_id").alias("id"), F.xxhash64("text").alias("hash"))
    found = shingles.near_copies(docs.select(key.alias("key"), "text"), "key", k=5, similarity=(4, 5))
    keep = found.where(F.col("key") == F.col("component")).select(F.struct("key.id", "key.hash").alias(wanted)).distinct()
    same = F.col("doc_id").eqNullSafe(F.col(f"{wanted}.id")) & (F.col(hash_) == F.col(f"{wanted}.hash"))
    return docs.withColumn(hash_, F.xxhash64("text")).join(keep, same, "left_semi").dropDuplicates(["doc_id", hash_]).select(*docs.columns)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each source repeated or cut to its target; a document at the cut is taken whole.

    Rows that are equal in id, text and source are one document with the copies
    of all; a null source is a source.  Texts without words have size 0 and come
    as often as their source is repeated whole.
    """
    own = lambda x: own_name(docs.columns, x)
    hash_, copies, copy, taken = own("text_hash"), own("copies"), own("copy"), own("taken")
    times = F.sum(F.col("epochs") + (F.col("part") > 0).cast("long")).cast("int")
    mixed = mixing.mix_sources(docs).groupBy("doc_id", "text_hash", "source").agg(times.alias(copies)).where(F.col(copies) > 0)
    mixed = mixed.select(F.struct("doc_id", "text_hash", "source").alias(taken), copies)
    same = F.col("doc_id").eqNullSafe(F.col(f"{taken}.doc_id")) & (F.col(hash_) == F.col(f"{taken}.text_hash")) & F.col("source").eqNullSafe(F.col(f"{taken}.source"))
    each = docs.withColumn(hash_, F.xxhash64("text")).dropDuplicates(["doc_id", hash_, "source"])
    return each.join(mixed, same).select(*docs.columns, F.explode(F.sequence(F.lit(1), F.col(copies))).alias(copy)).select(*docs.columns)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of 4096-token sequences with their token ids.

    Null and empty texts are the end id alone; repeated rows, ids and null ids
    are packed each for itself; an empty table gives no pieces.
    """
    packed = packing.pack_documents(docs)
    return packed.select("doc_id", "start", "length", "doc_tokens", "sequence_id", "offset", "ids")


STAGES = [
    ("quality classifier", quality_stage),
    ("line dedup", line_stage),
    ("SimHash near-dedup", near_duplicate_stage),
    ("mixing sources to target weights", mixing_stage),
    ("packing", packing_stage),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(*COLUMNS)
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name.split()[0].lower())
    return STAGES[-1][1](spark, docs, sf_dir)


#: The ranking, the fingerprints and the tokenizer can't be written in SQL; tests hold the stages against brute force.
ORACLE_SQL = None
