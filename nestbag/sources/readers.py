"""Raw sources by parser name: delimited lines, JSON, XML, Parquet, text, binary, HTML fragments, user parsers."""

from __future__ import annotations

from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def source(spark: SparkSession, parser: str, uri: str, *, schema=None, **options) -> DataFrame:
    """A bag from raw data, schema given or (JSON, XML, Parquet) inferred; malformed lines keep null fields."""
    spark = spark or SparkSession.getActiveSession()
    reader = spark.read if schema is None else spark.read.schema(schema)
    if parser == "line":
        return reader.options(sep=options.get("delimiter", ","), header=str(options.get("header", False)).lower(), mode="PERMISSIVE", timestampFormat="yyyy-MM-dd HH:mm:ss").csv(uri)
    if parser == "json":
        return reader.options(multiLine=str(options.get("multiline", False)).lower(), mode="PERMISSIVE").json(uri)
    if parser == "xml":
        return reader.format("xml").option("rowTag", options["row_tag"]).load(uri)
    if parser in ("parquet", "orc", "text"):
        return getattr(reader, parser)(uri)
    if parser == "binary":
        return spark.read.format("binaryFile").load(uri)
    if parser == "range":
        return spark.range(int(uri))
    if parser in PARSERS:
        kind = fragment_source(parser, *PARSERS[parser])
        spark.dataSource.register(kind)
        return spark.read.schema(schema or PARSERS[parser][1]).format(kind.name()).option("path", uri).load()
    raise ValueError(f"unknown parser {parser}")


#: User parsers: a function from a text file's lines to tuples, and the schema of the tuples.
PARSERS: dict[str, tuple[Callable[[Iterator[str]], Iterator[tuple]], str]] = {}


def register_parser(name: str, parse: Callable[[Iterator[str]], Iterator[tuple]], schema: str) -> None:
    """Add a stateful fragment parser: it sees one file's lines in order and yields records."""
    PARSERS[name] = (parse, schema)


def fragment_source(name: str, parse: Callable[[Iterator[str]], Iterator[tuple]], kind: str) -> type[DataSource]:
    """A data source of files that all executors see, each read by ``parse`` in one task.

    The classes are made here so that they travel to the workers by value,
    with the parser inside.
    """

    class File(InputPartition):
        def __init__(self, path: str):
            self.path = path

    class Reader(DataSourceReader):
        def __init__(self, paths: list[str]):
            self.paths = paths

        def partitions(self):
            return [File(p) for p in self.paths]

        def read(self, partition):
            with open(partition.path, encoding="utf-8") as f:
                yield from parse(iter(f))

    class Source(DataSource):
        @classmethod
        def name(cls) -> str:
            return f"nestbag_{name}"

        def schema(self) -> str:
            return kind

        def reader(self, schema) -> DataSourceReader:
            import os

            path = self.options["path"].removeprefix("file://")
            inside = sorted(f for f in os.listdir(path) if not f.startswith(("_", "."))) if os.path.isdir(path) else None
            return Reader([path] if inside is None else [os.path.join(path, f) for f in inside])

    return Source


def parse_links(pages: DataFrame, html: str = "html") -> DataFrame:
    """All columns and ``title`` and ``links`` (href values in page order)."""
    return pages.select("*", F.regexp_extract(html, "<title>([^<]*)</title>", 1).alias("title"), F.regexp_extract_all(html, F.lit('href="([^"]*)"'), F.lit(1)).alias("links"))


def sink(df: DataFrame, fmt: str, uri: str | None = None, *, partition_by: list[str] | None = None, mode: str = "overwrite", buckets: tuple[int, str] | None = None, table: str | None = None, **options) -> None:
    """Write to parquet, csv, json, xml, orc or the sink that discards (noop); bucketed output is a table."""
    w = df.write.mode(mode).options(**options)
    if partition_by:
        w = w.partitionBy(*partition_by)
    if fmt == "noop":
        w.format("noop").save()
    elif buckets:
        w.bucketBy(buckets[0], buckets[1]).sortBy(buckets[1]).format(fmt).saveAsTable(table)
    else:
        w.format(fmt).save(uri)
