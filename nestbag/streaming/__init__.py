"""Keyed reduces, joins and deduplication over unbounded inputs, on the events table's schema."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nestbag.operators.aggregates import Aggs, direct_columns
from nestbag.storage import shared_root

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def stream_source(spark: SparkSession, path: str, schema: str = EVENTS, fmt: str = "parquet", files_per_trigger: int | None = None) -> DataFrame:
    """A stream of the files that appear under ``path``."""
    reader = spark.readStream.schema(schema).format(fmt)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.load(path)


def with_watermark(df: DataFrame, ts: str = "ts", delay: str = "1 hour") -> DataFrame:
    return df.withWatermark(ts, delay)


def keyed_reduce_stream(df: DataFrame, key: list[str], aggs: Aggs, *, window: tuple[str, ...] | None = ("ts", "1 hour"), session: str | None = None) -> DataFrame:
    """Keyed reduce per window: only aggregates that merge, so state is one buffer a key and window.

    ``window`` is (column, size) or (column, size, slide); ``session`` a gap,
    which makes session windows over the same column.
    """
    parts: list[Column | str] = [*key]
    if session is not None:
        parts.append(F.session_window(window[0], session).alias("window"))
    elif window is not None:
        parts.append(F.window(*window).alias("window"))
    return df.groupBy(*parts).agg(*direct_columns(aggs))


def enrich(stream: DataFrame, static: DataFrame, left_key: str, right_key: str, *, bag: str | None = None) -> DataFrame:
    """Nesting join of a stream with a static table: rows of the stream keep an empty bag if nothing matches."""
    if bag is None:
        return stream.join(static, stream[left_key] == static[right_key], "left")
    kind = f"array<{static.select(F.struct('*').alias('s')).schema['s'].dataType.simpleString()}>"
    grouped = static.groupBy(F.col(right_key).alias("_k")).agg(F.collect_list(F.struct(*static.columns)).alias(bag))
    return stream.join(grouped, stream[left_key] == F.col("_k"), "left").withColumn(bag, F.coalesce(F.col(bag), F.array().cast(kind))).drop("_k")


def interval_join(a: DataFrame, b: DataFrame, key: str, ts: str = "ts", bound: str = "10 minutes", delay: str = "1 hour") -> DataFrame:
    """Pairs of events of one key of which the second follows within ``bound``; both sides' state expires."""
    x = a.withWatermark(ts, delay).select(*(F.col(c).alias(f"a_{c}") for c in a.columns))
    y = b.withWatermark(ts, delay).select(*(F.col(c).alias(f"b_{c}") for c in b.columns))
    test = (F.col(f"a_{key}") == F.col(f"b_{key}")) & (F.col(f"b_{ts}") >= F.col(f"a_{ts}")) & (F.col(f"b_{ts}") <= F.col(f"a_{ts}") + F.expr(f"interval {bound}"))
    return x.join(y, test, "inner")


def dedup(df: DataFrame, key: str = "event_id", ts: str = "ts", delay: str = "1 hour") -> DataFrame:
    return df.withWatermark(ts, delay).dropDuplicatesWithinWatermark([key])


def stateful_reduce(df: DataFrame, key: list[str], fn: Callable, output: str, state: str, mode: str = "update") -> DataFrame:
    """Custom state per key: ``fn(key, pandas batches, GroupState)`` yields pandas frames."""
    return df.groupBy(*key).applyInPandasWithState(fn, output, state, mode, "NoTimeout")


def run_available(df: DataFrame, name: str = "stream", mode: str = "complete") -> DataFrame:
    """Process what is there and return a frame that reads the result, which is Parquet in the shared folder.

    ``append`` and ``update`` give the rows of all batches; ``complete`` those
    of the last batch, which holds the whole result.
    """
    spark = df.sparkSession
    at = f"{shared_root(spark)}/nestbag/{name}-{uuid.uuid4().hex}"
    if mode == "append":
        run_to_parquet(df, f"{at}/out", f"{at}/checkpoint")
        return spark.read.schema(df.schema).parquet(f"{at}/out")
    done: list[str] = []

    def store(batch: DataFrame, number: int) -> None:
        path = f"{at}/out/batch={number}"
        batch.write.mode("overwrite").parquet(path)  # a batch that is run again replaces itself
        if path not in done:
            done.append(path)

    df.writeStream.foreachBatch(store).outputMode(mode).option("checkpointLocation", f"{at}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    wanted = done[-1:] if mode == "complete" else done
    return spark.read.schema(df.schema).parquet(*wanted) if wanted else spark.createDataFrame([], df.schema)


def run_to_parquet(df: DataFrame, path: str, checkpoint: str, mode: str = "append") -> None:
    df.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start().awaitTermination()


def run_batches(df: DataFrame, each: Callable[[DataFrame, int], None], checkpoint: str) -> None:
    df.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def check_streamable(query) -> None:
    """Refuse a query tree that cannot run on unbounded input: ordering, limits, repetition, or a group's bag that
    is used other than through mergeable aggregates.  The error says which."""
    from nestbag.lang import ast as A
    from nestbag.plans.combine import analyze

    for n in A.walk(query):
        if isinstance(n, A.Fix):
            raise ValueError("repetition needs the whole input; it cannot run on a stream")
        if isinstance(n, A.Select) and (n.order or n.limit is not None):
            raise ValueError("order and limit need the whole input; they cannot run on a stream")
        if isinstance(n, A.Select) and n.group:
            keys = set(A.pattern_vars(n.group.pattern))
            parts = [n.head, *([n.group.having] if n.group.having else [])]
            for v in [x for b in n.binds for x in A.pattern_vars(b.pattern) if x not in keys] + ["_group"]:
                if any(analyze(e, v) is None for e in parts):
                    raise ValueError(f"the bag of {v} escapes its group; a stream would have to keep it for ever")
