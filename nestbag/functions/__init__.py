"""Functions for queries: Column macros, and the surfaces for user code."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nestbag.operators.aggregates import register_monoid  # noqa: F401
from nestbag.plans.columns import register_function  # noqa: F401


def distance(a: list[Column], b: list[Column], squared: bool = False) -> Column:
    """Euclidean distance of two points given by coordinates."""
    total = F.lit(0.0)
    for x, y in zip(a, b, strict=True):
        total = total + (x - y) * (x - y)
    return total if squared else F.sqrt(total)


def array_distance(a: Column | str, b: Column | str) -> Column:
    """Euclidean distance of two vectors held in arrays."""
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x.cast("double")))


def canonical_bag(bag: Column) -> Column:
    """Bags that are equal up to order become equal arrays."""
    return F.array_sort(bag)


def canonical_map(m: Column) -> Column:
    """Maps as sorted entries, which can be compared, grouped and ordered."""
    return F.array_sort(F.map_entries(m))


def register_sql_function(spark: SparkSession, name: str, args: str, result: str, body: str) -> None:
    """A scalar function written in SQL: inlined by Catalyst."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {result} RETURN {body}")


def vectorized(fn: Callable, result: str):
    """A scalar Python function on pandas series, for what Columns can't express."""
    return F.pandas_udf(fn, result)


def grouped(fn: Callable, result: str):
    """A Python function from a group's series to one value; the group is held in memory."""
    return F.pandas_udf(fn, result)


def value_to_bag(df: DataFrame, fn: Callable, schema: str) -> DataFrame:
    """A Python map function over batches of rows."""
    return df.mapInPandas(fn, schema)
