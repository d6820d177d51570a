"""Mixing sources to target weights, with DataFrame functions only.

Every document gets a hash-random key.  Keys are cut into ranges; token counts
are summed for each source and range, the range totals are prefix-summed (a
table of sources x ranges, not of documents), and inside its range a document
adds the sizes that sort before it.  Offset plus local sum is the document's
prefix in its source, so the cut at the source's budget is exact although no
task ever sorts a whole source.  A budget above the source's size repeats the
source: whole epochs first, then the cut.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from nestbag.llm.arrow import own_name
from nestbag.storage import written


def word_count(text: Column) -> Column:
    """Runs of anything but ASCII white space; null counts 0."""
    return F.coalesce(F.regexp_count(text, F.lit("[^\\x20\\x09-\\x0D]+")), F.lit(0)).cast("long")


def weigh_in_turn(weights: tuple[float, ...] = (5.0, 2.0, 1.0)) -> Column:
    """Weight of the n-th source (column ``n`` from 0) when weights repeat in turn."""
    out = F.lit(float(weights[-1]))
    for i in range(len(weights) - 2, -1, -1):
        out = F.when(F.col("n") % len(weights) == i, F.lit(float(weights[i]))).otherwise(out)
    return out


def source_targets(sizes: DataFrame, *, total_share: float = 1.5, max_epochs: float = 2.0, weight: Column | None = None) -> DataFrame:
    """(source, source_size, target) from (source, source_size).

    All targets together are ``total_share`` of all sizes, dealt by weight; a
    source takes at most ``max_epochs`` times its size and what it can't take
    is dealt again by weight.  That ends at one level for all sources which are
    not full, so the level is found directly: sources in order of how soon they
    fill, with running sums of capacity and weight.  One row a source.
    """
    by_name = W.orderBy(F.col("source").asc_nulls_last())
    ranked = sizes.withColumn("n", F.row_number().over(by_name) - 1).withColumn("w", weigh_in_turn() if weight is None else weight).withColumn("cap", F.col("source_size") * F.lit(max_epochs))
    fill = W.orderBy(F.col("cap") / F.col("w"), F.col("n"))
    before = fill.rowsBetween(W.unboundedPreceding, -1)
    everything = W.partitionBy()
    level = (F.sum("source_size").over(everything) * F.lit(total_share) - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / (F.sum("w").over(everything) - F.coalesce(F.sum("w").over(before), F.lit(0.0)))
    # The first source in filling order that doesn't fill fixes the level of all that follow.
    levelled = ranked.withColumn("level", level).withColumn("open", F.col("level") * F.col("w") <= F.col("cap"))
    fixed = F.first(F.when(F.col("open"), F.col("level")), ignorenulls=True).over(fill.rowsBetween(W.unboundedPreceding, W.unboundedFollowing))
    target = F.when(fixed.isNull(), F.col("cap")).otherwise(F.least(F.col("cap"), fixed * F.col("w")))
    return levelled.select("source", "source_size", target.alias("target"))


def mix_sources(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
    *,
    total_share: float = 1.5,
    max_epochs: float = 2.0,
    weight: Column | None = None,
    rows_in_range: int = 100_000,
) -> DataFrame:
    """One row per document: id_col, source, size, key, text_hash, source_size, target, epochs, part, taken.

    ``size`` is the word count; ``epochs`` whole copies are taken and ``part``
    words of one more, ``taken`` in all.  A source takes its target, rounded to
    whole words; documents are cut in order of ``key``, the md5 of id and text,
    so reruns agree and rows without an id, or with one id, spread over the
    ranges like all others.  Null sources are a source of their own (the last);
    null texts have size 0; rows that are equal in id and text follow each
    other, smaller sizes first.  A source without words has target 0.  Only the
    three named columns are read.  An empty table gives an empty result.  An
    output column that would be called like ``id_col`` gets an underscore behind.

    Per source there are windows over one row each (rank, capacity, weight); they
    are sorted in one task, which holds for as many sources as there are hosts.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    named = F.concat(F.coalesce(F.col(id_col).cast("string"), F.lit("")), F.lit("/"), F.md5(text.cast("binary")))
    sized = docs.select(F.col(id_col).alias("id"), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size"), F.md5(named.cast("binary")).alias("key"), F.xxhash64(text_col).alias("text_hash"))
    sized = written(sized, "mix")
    # Ranges of the key space: its leading hexadecimal digits, as many as give ranges of about rows_in_range rows in the largest source.
    counts = sized.groupBy("source").agg(F.count("*").alias("n"), F.sum("size").alias("source_size"))
    largest = counts.agg(F.max("n")).first()[0] or 0
    digits = 1
    while largest > rows_in_range * 16**digits:
        digits += 1
    ranged = sized.withColumn("range", F.substring("key", 1, digits))
    sums = ranged.groupBy("source", "range").agg(F.sum("size").alias("range_size"))
    offset = F.sum("range_size").over(W.partitionBy("source").orderBy("range").rowsBetween(W.unboundedPreceding, W.currentRow)) - F.col("range_size")
    targets = source_targets(counts.select("source", "source_size"), total_share=total_share, max_epochs=max_epochs, weight=weight)
    budget = F.floor(F.col("target") + F.lit(0.5)).cast("long")
    plan = (
        sums.withColumn("offset", offset)
        .join(targets.withColumnRenamed("source", "_s"), F.col("source").eqNullSafe(F.col("_s")))
        .drop("_s")
        .withColumn("epochs", F.when(F.col("source_size") > 0, F.floor(budget / F.col("source_size"))).otherwise(F.lit(0)).cast("long"))
        .withColumn("rest", budget - F.col("epochs") * F.col("source_size"))
        .select(F.col("source").alias("_s"), F.col("range").alias("_r"), "offset", "source_size", "target", "epochs", "rest")
    )
    inside = W.partitionBy("source", "range").orderBy("key", "id", "size", "text_hash").rowsBetween(W.unboundedPreceding, W.currentRow)
    local = ranged.withColumn("local", F.sum("size").over(inside) - F.col("size"))
    placed = local.join(plan, F.col("source").eqNullSafe(F.col("_s")) & (F.col("range") == F.col("_r")))
    part = F.greatest(F.lit(0), F.least(F.col("size"), F.col("rest") - F.col("offset") - F.col("local")))
    made = placed.withColumn("part", part.cast("long")).withColumn("taken", F.col("epochs") * F.col("size") + F.col("part"))
    names = ("source", "size", "key", "text_hash", "source_size", "target", "epochs", "part", "taken")
    return made.select(F.col("id").alias(id_col), *(F.col(n).alias(own_name([id_col], n)) for n in names))
