"""The plans that the operators are compared with."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nestbag.operators.aggregates import Aggs, direct_columns
from nestbag.operators.fixpoint import materialize
from nestbag.operators.physical import Keys, _keys, keyed_reduce


def flat_join_then_group(x: DataFrame, y: DataFrame, kx: Keys, ky: Keys, group: Sequence[str], aggs: Aggs, *, boundary: bool = True, how: str = "inner") -> DataFrame:
    """Flat join, then group-by: two jobs, with the joined rows stored between them if ``boundary``."""
    kx, ky = _keys(kx), _keys(ky)
    joined = x.join(y.select(*dict.fromkeys([*ky, *(c for c in y.columns)])), [x[a] == y[b] for a, b in zip(kx, ky)], how)
    if boundary:
        joined = materialize(joined, tag="joined")
    return joined.groupBy(*group).agg(*direct_columns(aggs))


def outer_join_then_group(x: DataFrame, y: DataFrame, kx: Keys, ky: Keys, group: Sequence[str], aggs: Aggs, *, boundary: bool = False) -> DataFrame:
    """The usual relational unnesting: left outer join, then group-by."""
    return flat_join_then_group(x, y, kx, ky, group, aggs, boundary=boundary, how="left")


def nested_loop(x: DataFrame, y: DataFrame, theta: Column, aggs: Aggs) -> DataFrame:
    """Every left row against every right row, grouped by left row.  For small inputs only."""
    numbered = x.withColumn("_row", F.monotonically_increasing_id())
    pairs = numbered.join(F.broadcast(y), theta, "left")
    return pairs.groupBy("_row", *x.columns).agg(*direct_columns(aggs)).drop("_row")


def separate_flat_maps(src: DataFrame, steps: Sequence) -> DataFrame:
    """Flat maps that are not fused: each one's result is stored before the next reads it."""
    for f in steps:
        src = materialize(f(src), tag="flatmap")
    return src


def reduce_without_combiner(src: DataFrame, key: Sequence[Column | str], aggs: Aggs) -> DataFrame:
    """Every value is shuffled and each group is held whole."""
    return keyed_reduce(src, key, aggs=aggs, mode="materialize")


def hand_written_reduce(src: DataFrame, key: Sequence[str], fn, schema: str) -> DataFrame:
    """A custom Python reducer plugged in where a declared one would do."""
    return src.groupBy(*key).applyInPandas(fn, schema)


def catalyst_sql(spark: SparkSession, text: str, **tables: DataFrame) -> DataFrame:
    """Catalyst's own plan of the same query."""
    return spark.sql(text, **tables)
