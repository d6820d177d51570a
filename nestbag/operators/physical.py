"""The physical operators: flat map, keyed reduce, nesting join, replicated join, block cross.

Functions over rows are Columns, so that Catalyst prunes, pushes down and
compiles them; Python callables appear only at edges marked so.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nestbag.operators.aggregates import Aggs, collect_bag, direct_columns, finish_columns, merge_columns, unit_columns

Keys = Sequence[str] | str


def _keys(k: Keys) -> list[str]:
    return [k] if isinstance(k, str) else list(k)


def estimated_bytes(df: DataFrame) -> int:
    """Catalyst's size estimate of a frame (file sizes propagated through the plan)."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def fits(df: DataFrame, max_bytes: int, row_bytes: int = 64) -> bool:
    """Whether a frame is small enough to copy.  Where Catalyst knows no size (a frame made from rows) or takes the
    product of both sides for it (a join), rows are counted and measured up to the limit."""
    plan = df._jdf.queryExecution().optimizedPlan()
    size = int(str(plan.stats().sizeInBytes()))
    if size <= max_bytes:
        return True
    if size < 1 << 60 and not re.search(r"\bJoin\b", plan.toString()):
        return False
    most = max_bytes // row_bytes
    width = sum((_bytes(df, c, kind) for c, kind in df.dtypes), F.lit(0).cast("long"))
    found = df.limit(most + 1).select(width.alias("width")).agg(F.count("*").alias("n"), F.sum("width").alias("size")).first()
    return found["n"] <= most and (found["size"] or 0) <= max_bytes


def _bytes(df: DataFrame, c: str, kind: str) -> Column:
    """The bytes of a column's value."""
    x = F.col(f"`{c}`")
    if kind in ("string", "binary"):
        return F.coalesce(F.octet_length(x), F.lit(0)).cast("long")
    if kind.startswith(("array", "map", "struct")):
        return F.coalesce(F.octet_length(F.to_json(F.struct(x))), F.lit(0)).cast("long")
    return F.lit(8)


# --- flat map ---------------------------------------------------------------


def flat_map(src: DataFrame, columns: Sequence[Column | str] = ("*",), *, where: Column | None = None, unnest: tuple[str, Column] | None = None, outer: bool = False) -> DataFrame:
    """Each row to none, one or many: an optional nested bag to unnest, a filter, a projection.  No shuffle."""
    out = src
    if unnest is not None:
        name, bag = unnest
        out = out.select("*", (F.explode_outer if outer else F.explode)(bag).alias(name))
    if where is not None:
        out = out.where(where)
    return out.select(*columns)


# --- keyed reduce -----------------------------------------------------------


def keyed_reduce(src: DataFrame, key: Sequence[Column | str], value: Column | None = None, *, aggs: Aggs | None = None, reduce: Callable[[Column], Column] | None = None, python: tuple[Callable, str] | None = None, mode: str = "auto") -> DataFrame:
    """Group by ``key`` and reduce each group, in one shuffle.

    ``mode='stream'`` takes ``aggs`` and never holds a group.  ``'materialize'``
    collects the group's ``value`` bag for ``reduce`` (Column to array Column,
    one row out for each element), and is what an escaping bag needs.
    ``python`` = (function on a pandas group, schema) is for opaque reducers.
    ``'auto'`` picks the first that is given.  A null key is a group.
    """
    if mode == "auto":
        mode = "stream" if aggs is not None else "python" if python is not None else "materialize"
    keyed = src.groupBy(*key)
    if mode == "stream":
        return keyed.agg(*direct_columns(aggs))
    if mode == "python":
        fn, schema = python
        return keyed.applyInPandas(fn, schema)
    if aggs is not None:  # a group held whole although aggregates would do: the baseline without combiner
        from nestbag.operators.aggregates import over_array

        bags = [collect_bag(x).alias(n) for n, (_, x) in aggs.items()]
        held = keyed.agg(*bags)
        names = [c for c in held.columns if c not in aggs]
        return held.select(*names, *(over_array(fn, F.col(n)).alias(n) for n, (fn, _) in aggs.items()))
    held = keyed.agg(collect_bag(value).alias("bag"))
    if reduce is None:
        return held
    names = [c for c in held.columns if c != "bag"]
    return held.select(*names, F.explode(reduce(F.col("bag"))).alias("value"))


def keyed_reduce_combined(src: DataFrame, key: Keys, aggs: Aggs, *, salt: int = 0) -> DataFrame:
    """Keyed reduce with an explicit combiner: partials are merged before the shuffle and again after it.

    Spark's own partial aggregation is the combiner (one record a key and
    task).  ``salt`` > 0 adds a second level: keys are first reduced in that
    many parts, so a key with a third of all rows is spread over ``salt`` tasks.
    """
    keys = _keys(key)
    unit = src.select(*keys, *unit_columns(aggs), *([F.pmod(F.monotonically_increasing_id(), F.lit(salt)).alias("_salt")] if salt else []))
    if salt:
        unit = unit.groupBy(*keys, "_salt").agg(*merge_columns(aggs)).drop("_salt")
    return unit.groupBy(*keys).agg(*merge_columns(aggs)).select(*keys, *finish_columns(aggs))


# --- nesting join -----------------------------------------------------------


@dataclass(frozen=True)
class Reducer:
    """What a nesting join makes of each left row and its bag of right rows.

    ``aggs``: aggregates of the right bag; ``bag``: name for the bag itself and
    the right columns in it; ``product``: the plain join.  ``python`` is a
    function of two pandas frames with its schema.  With ``keep_empty`` a left
    row without partners stays (its bag is empty).
    """

    aggs: Aggs | None = None
    bag: tuple[str, Sequence[str]] | None = None
    product: bool = False
    python: tuple[Callable, str] | None = None
    keep_empty: bool = True


def _right_side(y: DataFrame, ky: list[str], r: Reducer) -> DataFrame:
    """Right rows grouped by key: aggregates or the bag, one row a key; null keys match nothing."""
    there = y.where(" AND ".join(f"`{k}` IS NOT NULL" for k in ky))
    if r.aggs is not None:
        return there.select(*(F.col(k).alias(f"_k{i}") for i, k in enumerate(ky)), *unit_columns(r.aggs)).groupBy(*(f"_k{i}" for i in range(len(ky)))).agg(*merge_columns(r.aggs))
    name, columns = r.bag
    return there.groupBy(*(F.col(k).alias(f"_k{i}") for i, k in enumerate(ky))).agg(F.collect_list(F.struct(*columns)).alias(name))


def _attach(x: DataFrame, grouped: DataFrame, kx: list[str], r: Reducer, replicate: bool) -> DataFrame:
    side = F.broadcast(grouped) if replicate else grouped
    on = [F.col(k) == F.col(f"_k{i}") for i, k in enumerate(kx)]
    joined = x.join(side, on, "left" if r.keep_empty else "inner")
    if r.aggs is not None:
        return joined.select(*x.columns, *finish_columns(r.aggs))
    name, _ = r.bag
    kind = grouped.schema[name].dataType
    return joined.select(*x.columns, F.coalesce(F.col(name), F.array().cast(kind)).alias(name))


def tagged_union(x: DataFrame, kx: Keys, y: DataFrame, ky: Keys, right: Sequence[Column]) -> DataFrame:
    """Both sides in one stream: (_k.., _salt, _tag, _left struct, right columns).

    Null keys on the left get a salt of their own, so that they meet nothing
    and do not gather in one group; on the right they are left out.
    """
    kx, ky = _keys(kx), _keys(ky)
    lost = " OR ".join(f"`{k}` IS NULL" for k in kx)
    salt = F.when(F.expr(lost), F.pmod(F.xxhash64(*x.columns), F.lit(4096))).otherwise(F.lit(0)).cast("long")
    left = x.select(*(F.col(k).alias(f"_k{i}") for i, k in enumerate(kx)), salt.alias("_salt"), F.lit(1).alias("_tag"), F.struct(*x.columns).alias("_left"))
    there = y.where(" AND ".join(f"`{k}` IS NOT NULL" for k in ky))
    side = there.select(*(F.col(k).alias(f"_k{i}") for i, k in enumerate(ky)), F.lit(0).cast("long").alias("_salt"), F.lit(2).alias("_tag"), *right)
    return left.unionByName(side, allowMissingColumns=True)


def cogroup_join(x: DataFrame, y: DataFrame, kx: Keys, ky: Keys, r: Reducer, *, strategy: str = "auto", stream_left: bool = False, max_broadcast: int = 64 << 20) -> DataFrame:
    """Nesting equi-join: each left row with what ``r`` makes of the bag of its right partners.

    Strategies: ``tagged`` (one union, one shuffle, one aggregation), ``preagg``
    (the right side is reduced first, left rows never enter an aggregation
    buffer), ``stream`` (the right bag is grouped, left rows stream past it),
    ``product`` (plain join), ``pandas`` (opaque reducer), ``replicated`` when
    the grouped right side is estimated below ``max_broadcast`` bytes.
    """
    kx, ky = _keys(kx), _keys(ky)
    if strategy == "auto":
        if r.python is not None:
            strategy = "pandas"
        elif r.product:
            strategy = "product"
        elif r.aggs is not None:
            strategy = "preagg"
        else:
            strategy = "stream"
        # Copying the grouped right side spares the shuffle of the left one, which pays when that is the larger.
        if strategy in ("preagg", "stream") and estimated_bytes(y) <= max_broadcast and estimated_bytes(x) > 2 * estimated_bytes(y):
            strategy = "replicated"
    if stream_left and strategy == "tagged":
        strategy = "stream"
    if strategy == "product":
        return x.join(y, [x[a] == y[b] for a, b in zip(kx, ky)], "inner")
    if strategy == "pandas":
        fn, schema = r.python
        return x.groupBy(*kx).cogroup(y.groupBy(*ky)).applyInPandas(fn, schema)
    if strategy in ("preagg", "stream", "replicated"):
        return _attach(x, _right_side(y, ky, r), kx, r, strategy == "replicated")
    if strategy != "tagged":
        raise ValueError(f"unknown strategy {strategy}")
    keys = [*(f"_k{i}" for i in range(len(kx))), "_salt"]
    if r.aggs is not None:
        mixed = tagged_union(x, kx, y, ky, unit_columns(r.aggs))
        groups = mixed.groupBy(*keys).agg(F.collect_list("_left").alias("_lefts"), F.count(F.when(F.col("_tag") == 2, 1)).alias("_n"), *merge_columns(r.aggs))
        result = finish_columns(r.aggs)
    else:
        name, columns = r.bag
        mixed = tagged_union(x, kx, y, ky, [F.struct(*columns).alias("_right")])
        groups = mixed.groupBy(*keys).agg(F.collect_list("_left").alias("_lefts"), F.count(F.when(F.col("_tag") == 2, 1)).alias("_n"), F.collect_list("_right").alias(name))
        result = [F.col(name)]
    if not r.keep_empty:
        groups = groups.where("_n > 0")
    return groups.select(F.explode("_lefts").alias("_l"), *result).select("_l.*", *(c for c in (r.aggs or {r.bag[0]: None})))


def self_join_reduce(src: DataFrame, structure: Sequence[str], key: str, emit: Column, value: Column, aggs: Aggs) -> DataFrame:
    """A self-join in one pass: every row emits itself under ``key`` and, for each element of ``emit``, a
    contribution ``value`` under that element; the reducer splits them by tag.

    Contributions merge before the shuffle; the row itself passes through as a
    bag of at most one.  Rows whose key gets no contribution, and contributions
    without a row, are dropped (inner semantics).
    """
    name = next(iter(aggs))
    fields = [*structure]
    itself = F.struct(F.col(key).alias("_to"), F.struct(*fields).alias("_row"), F.lit(None).cast("double").alias("_value"))
    row_type = src.select(F.struct(*fields).alias("r")).schema["r"].dataType.simpleString()
    others = F.transform(emit, lambda t: F.struct(t.alias("_to"), F.lit(None).cast(row_type).alias("_row"), value.cast("double").alias("_value")))
    mixed = src.select(F.inline(F.concat(F.array(itself), others)))
    spec = {name: (aggs[name][0], F.col("_value"))}
    grouped = mixed.select("_to", "_row", *unit_columns(spec)).groupBy("_to").agg(F.collect_list("_row").alias("_rows"), *merge_columns(spec))
    there = grouped.where(F.col(next(iter(_partial_names(spec)))).isNotNull() & (F.size("_rows") > 0))
    return there.select(F.explode("_rows").alias("_r"), *finish_columns(spec)).select("_r.*", name)


def _partial_names(aggs: Aggs) -> list[str]:
    from nestbag.operators.aggregates import partials

    return list(partials(aggs))


# --- replicated join, cross product, theta joins ----------------------------


def replicated_join(x: DataFrame, y: DataFrame, kx: Keys, ky: Keys, r: Reducer, *, max_broadcast: int = 1 << 30) -> DataFrame:
    """Fragment-replicate join: the grouped right side goes to every worker, the left side is not shuffled.

    Refused when the right side is estimated above ``max_broadcast`` bytes.
    """
    if not fits(y, max_broadcast):
        raise ValueError("the right side is too large to replicate; use cogroup_join")
    if r.product:
        kx, ky = _keys(kx), _keys(ky)
        return x.join(F.broadcast(y), [x[a] == y[b] for a, b in zip(kx, ky)], "inner")
    return cogroup_join(x, y, kx, ky, r, strategy="replicated")


def block_cross(x: DataFrame, y: DataFrame, theta: Column | None = None, *, max_broadcast: int = 64 << 20, max_pairs: int = 10**10) -> DataFrame:
    """Every left row against the replicated right side, kept where ``theta`` holds.

    Only for a right side estimated below ``max_broadcast`` bytes and a product
    within ``max_pairs``: a larger one is refused, never run silently.
    """
    if not fits(y, max_broadcast):
        raise ValueError("the right side of a cross product is too large; use range_join or band_join")
    rows = y.count()
    if rows * max(1, x.count()) > max_pairs:
        raise ValueError("the cross product has too many pairs")
    joined = x.join(F.broadcast(y), theta, "inner") if theta is not None else x.crossJoin(F.broadcast(y))
    return joined


def range_join(x: DataFrame, y: DataFrame, point: str, low: str, high: str, width: float) -> DataFrame:
    """Left points in right intervals [low, high]: both are dealt to bins of ``width``, then filtered.

    An interval is copied to each bin it touches; a point stands in one bin, so
    no pair comes twice.
    """
    bins = F.sequence(F.floor(F.col(low) / F.lit(width)).cast("long"), F.floor(F.col(high) / F.lit(width)).cast("long"))
    left = x.withColumn("_bin", F.floor(F.col(point) / F.lit(width)).cast("long"))
    right = y.where(F.col(low) <= F.col(high)).select("*", F.explode(bins).alias("_bin"))
    return left.join(right, "_bin").where((F.col(point) >= F.col(low)) & (F.col(point) <= F.col(high))).drop("_bin")


def band_join(x: DataFrame, y: DataFrame, a: str, b: str, eps: float) -> DataFrame:
    """Pairs with |a - b| <= eps, by bins of that width; left rows are sent to the neighbouring bins too.

    Bins are wider by a millionth, since a difference may be rounded down to ``eps``.
    """
    width = F.lit(eps * (1 + 2**-20))
    near = F.array(*(F.floor(F.col(a) / width).cast("long") + F.lit(i) for i in (-1, 0, 1)))
    left = lambda df: df.select("*", F.explode(near).alias("_bin"))
    return cell_join(x, y.withColumn("_cell", F.floor(F.col(b) / width).cast("long")), "_bin", "_cell", F.abs(F.col(a) - F.col(b)) <= F.lit(eps), [b], left).drop("_bin", "_cell")


def theta_join(x: DataFrame, y: DataFrame, kx: Keys, ky: Keys, theta: Column, by: Sequence[str]) -> DataFrame:
    """Equi-join with a further condition ``theta`` on left columns and the right columns ``by``."""
    return cell_join(x, y, kx, ky, theta, by)


def cell_join(x: DataFrame, y: DataFrame, kx: Keys, ky: Keys, theta: Column, by: Sequence[str], left: Callable[[DataFrame], DataFrame] = lambda df: df, *, max_broadcast: int = 64 << 20, task_rows: int = 4096, cell_rows: int = 4096) -> DataFrame:
    """Equi-join whose rows also meet ``theta``, for few distinct values: right rows alike in keys and ``by`` are one
    cell, so ``theta`` is tested once a cell and the pairs that fail it are never formed.

    Left rows are dealt evenly over tasks of some ``task_rows`` rows, whatever their keys, and then go through ``left``.
    Cells go to every worker if they are small; else they are copied to as many parts as the left rows of all keys are
    dealt to.  A cell of more than ``cell_rows`` rows or so is held in pieces.  Of -0.0 and 0.0 in ``by``, 0.0 comes back.
    """
    kx, ky, by = _keys(kx), _keys(ky), list(by)
    rest = [c for c in y.columns if c not in {*ky, *by}]
    small = estimated_bytes(y) <= max_broadcast
    there = y.where(" AND ".join(f"`{c}` IS NOT NULL" for c in [*ky, *by]))
    sizes = there.groupBy(*ky, *by).agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
    pieces = -(-sizes // cell_rows) or 1
    cells = there.groupBy(*ky, *by, F.pmod(F.xxhash64(*rest), F.lit(pieces)).alias("_piece") if rest else F.lit(0).alias("_piece")).agg(F.collect_list(F.struct(*rest) if rest else F.lit(0)).alias("_cell_rows")).drop("_piece")
    tasks = min(max(x.sparkSession.sparkContext.defaultParallelism, -(-x.count() // task_rows)), 10_000)
    on = [F.col(a) == F.col(b) for a, b in zip(kx, ky)]
    if small:
        joined = left(x.repartition(tasks)).join(F.broadcast(cells), [*on, theta], "inner")
    else:
        copies = min(tasks, 64)
        dealt = left(x.withColumn("_part", F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(copies))))
        spread = cells.select("*", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(copies - 1).cast("long"))).alias("_copy"))
        joined = dealt.join(spread, [*on, F.col("_part") == F.col("_copy"), theta], "inner").drop("_part", "_copy")
    out = joined.select("*", F.explode("_cell_rows").alias("_row")).drop("_cell_rows")
    return out.select("*", *(F.col("_row")[c].alias(c) for c in rest)).drop("_row")
