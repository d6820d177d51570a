"""Aggregates over bags with the empty-bag rules of the data model, declared once for every operator.

An aggregate is (name, column).  Over an empty bag count and sum are 0, all is
true, some is false; avg, min and max are null.  A null predicate does not hold.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

Aggs = dict[str, tuple[str, Column]]


@dataclass(frozen=True)
class Monoid:
    """A mergeable aggregate: ``unit`` lifts an element, ``merge`` is an aggregate function over partials,
    ``finish`` reads the result, ``zero`` stands for the empty bag."""

    zero: Column | Callable[[], Column] | None
    unit: Callable[[Column], Column]
    merge: Callable[[Column], Column]
    finish: Callable[[Column], Column] = lambda x: x


def _zero(x):
    return x() if callable(x) else x


MONOIDS: dict[str, Monoid] = {
    "sum": Monoid(lambda: F.lit(0), lambda x: x, F.sum),
    "count": Monoid(lambda: F.lit(0), lambda x: F.when(x.isNotNull(), F.lit(1)).otherwise(F.lit(0)).cast("long"), F.sum),
    "min": Monoid(None, lambda x: x, F.min),
    "max": Monoid(None, lambda x: x, F.max),
    "all": Monoid(lambda: F.lit(True), lambda x: F.coalesce(x, F.lit(False)), F.bool_and),
    "some": Monoid(lambda: F.lit(False), lambda x: F.coalesce(x, F.lit(False)), F.bool_or),
    "product": Monoid(lambda: F.lit(1.0), lambda x: x.cast("double"), F.product),
    "set": Monoid(lambda: F.array(), lambda x: F.struct(x.alias("x")), lambda x: F.transform(F.collect_set(x), lambda s: s["x"])),
}


def collect_bag(x: Column) -> Column:
    """All elements of a group as an array, nulls included (``collect_list`` alone leaves them out)."""
    return F.transform(F.collect_list(F.struct(x.alias("x"))), lambda s: s["x"])


def register_monoid(name: str, zero, unit, merge, finish=lambda x: x) -> None:
    """Add a user aggregate; ``merge`` must be associative and commutative with identity ``zero``."""
    MONOIDS[name] = Monoid(zero, unit, merge, finish)


def partials(aggs: Aggs) -> dict[str, tuple[str, Column]]:
    """The monoid uses behind ``aggs``: avg becomes a sum and a count; equal uses are computed once."""
    out: dict[str, tuple[str, Column]] = {}
    for name, (fn, x) in aggs.items():
        if fn == "avg":
            out[f"{name}__sum"] = ("sum", x)
            out[f"{name}__count"] = ("count", x)
        else:
            out[name] = (fn, x)
    return out


def unit_columns(aggs: Aggs, when: Column | None = None) -> list[Column]:
    """One column of partial values per monoid use; rows outside ``when`` give null, which merges leave out."""
    out = []
    for name, (fn, x) in partials(aggs).items():
        u = MONOIDS[fn].unit(x)
        out.append((u if when is None else F.when(when, u)).alias(name))
    return out


def merge_columns(aggs: Aggs) -> list[Column]:
    return [MONOIDS[fn].merge(F.col(name)).alias(name) for name, (fn, _) in partials(aggs).items()]


def finish_columns(aggs: Aggs) -> list[Column]:
    """The results, read from merged partials of the same names."""
    out = []
    for name, (fn, _) in aggs.items():
        if fn == "avg":
            out.append(F.try_divide(F.col(f"{name}__sum"), F.col(f"{name}__count")).alias(name))
        else:
            m = MONOIDS[fn]
            x = F.col(name) if m.zero is None else F.coalesce(F.col(name), _zero(m.zero))
            out.append(m.finish(x).alias(name))
    return out


def direct_columns(aggs: Aggs) -> list[Column]:
    """The same aggregates in one step, for a plain groupBy (Spark splits them into partial and final itself)."""
    out = []
    for name, (fn, x) in aggs.items():
        if fn == "avg":
            out.append(F.avg(x).alias(name))
            continue
        m = MONOIDS[fn]
        merged = m.merge(m.unit(x))
        out.append(m.finish(merged if m.zero is None else F.coalesce(merged, _zero(m.zero))).alias(name))
    return out


def over_array(fn: str, bag: Column) -> Column:
    """An aggregate of a bag held in an array column."""
    clean = F.filter(bag, lambda x: x.isNotNull())
    if fn == "count":
        return F.size(bag).cast("long")
    if fn == "sum":
        return F.aggregate(clean, F.lit(0.0), lambda a, x: a + x.cast("double"))
    if fn == "avg":
        return F.try_divide(F.aggregate(clean, F.lit(0.0), lambda a, x: a + x.cast("double")), F.size(clean))
    if fn == "min":
        return F.array_min(bag)
    if fn == "max":
        return F.array_max(bag)
    if fn == "all":
        return F.forall(bag, lambda x: F.coalesce(x, F.lit(False)))
    if fn == "some":
        return F.exists(bag, lambda x: F.coalesce(x, F.lit(False)))
    if fn == "product":
        return F.aggregate(clean, F.lit(1.0), lambda a, x: a * x.cast("double"))
    if fn == "set":
        return F.array_distinct(bag)
    raise ValueError(f"no array form of {fn}")
