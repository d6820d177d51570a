"""Algebra and physical nodes to DataFrames.

Every bag is a frame with one column ``v`` that holds the element; the shape of
a flat map decides between a projection, a filter and an unnest.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestbag.lang import ast as A
from nestbag.operators.aggregates import MONOIDS, collect_bag, over_array
from nestbag.operators.fixpoint import fixpoint
from nestbag.operators.physical import block_cross, fits
from nestbag.plans.columns import BindError, column
from nestbag.plans.combine import MERGEABLE, element_of

Tables = dict[str, DataFrame]

#: A side of at most so many bytes may be copied to all workers.
MAX_COPIED = 64 << 20


def as_elements(df: DataFrame) -> DataFrame:
    return df.select(F.struct(*df.columns).alias("v")) if df.columns != ["v"] else df


def flat_rows(df: DataFrame) -> DataFrame:
    """Elements that are records as plain columns again."""
    kind = df.schema["v"].dataType
    return df.select("v.*") if kind.typeName() == "struct" else df.select(F.col("v").alias("value"))


def to_dataframe(n: A.Node, tables: Tables, joined: bool = False) -> DataFrame:
    """The lazy frame of a core or physical node; free variables name tables.

    With ``joined``, keyed reduces that merge two roles stem from joins that
    form pairs, so rows with null keys match nothing and are left out.
    """
    go = lambda e: to_dataframe(e, tables, joined)
    match n:
        case A.Var(x):
            if x not in tables:
                raise BindError(f"unknown table {x}")
            return as_elements(tables[x])
        case A.FlatMap(f, src):
            return _flat_map(go(src), f)
        case A.BagUnion(x, y):
            return go(x).unionByName(go(y))
        case A.Distinct(src):
            return go(src).distinct()
        case A.GroupByKey(src):
            return _grouped(go(src)).select(F.struct(F.col("k").alias("_1"), F.col("bag").alias("_2")).alias("v"))
        case A.KeyedReduce(m, r, src):
            pairs = _flat_map(go(src), m)
            return _reduced(pairs.where("v._1 is not null") if joined and isinstance(m.body, A.BagUnion) else pairs, r)
        case A.CombinedReduce(m, c, r, src):
            return _combined(n, go(src))
        case A.NestJoin(kx, ky, r, x, y):
            left = go(x).select(column(kx.body, {kx.params[0]: F.col("v")}).alias("k"), "v")
            right = go(y).select(column(ky.body, {ky.params[0]: F.col("v")}).alias("k"), "v")
            return _cogroup(left, right, r)
        case A.CoGroup(mx, my, r, x, y):
            pair = [F.col("v._1").alias("k"), F.col("v._2").alias("v")]
            return _cogroup(_flat_map(go(x), mx).select(*pair), _flat_map(go(y), my).select(*pair), r)
        case A.Replicated(kx, ky, r, x, y):
            right = go(y).select(column(ky.body, {ky.params[0]: F.col("v")}).alias("k"), F.col("v").alias("w")).where("k IS NOT NULL").groupBy("k").agg(collect_bag(F.col("w")).alias("ws"))
            left = go(x).withColumn("_key", column(kx.body, {kx.params[0]: F.col("v")}))
            small = fits(right, MAX_COPIED)  # a larger side is joined by a shuffle, with the same result
            both = left.join(F.broadcast(right) if small else right, F.col("_key") == F.col("k"), "left")
            bag = F.coalesce(F.col("ws"), F.array().cast(right.schema["ws"].dataType))
            return both.select(F.explode(column(r.body, {r.params[0]: F.col("v"), r.params[1]: bag})).alias("v"))
        case A.Cross(r, x, y):
            pairs = block_cross(go(x), go(y).withColumnRenamed("v", "w"))
            return pairs.select(F.explode(column(r.body, {r.params[0]: F.col("v"), r.params[1]: F.col("w")})).alias("v"))
        case A.Fix(x, init, body, limit):

            def step(state: DataFrame) -> DataFrame:
                pairs = to_dataframe(body, tables | {x: state}, joined)
                return pairs.select(F.col("v._1").alias("v"), F.col("v._2").alias("_changed"))

            return fixpoint(go(init), step, limit=limit).df
        case A.Select():
            from nestbag.plans.derive import compile_select

            return as_elements(compile_select(n, tables))
    raise BindError(f"{type(n).__name__} is not a bag over tables")


def _flat_map(src: DataFrame, f: A.Lam) -> DataFrame:
    (x,) = f.params
    env = {x: F.col("v")}
    body = f.body
    if isinstance(body, A.BagLit) and len(body.items) == 1:
        return src.select(column(body.items[0], env).alias("v"))
    if isinstance(body, A.If) and body.no == A.BagLit(()):
        kept = src.where(column(body.test, env))
        return _flat_map(kept, A.Lam(f.params, body.yes))
    if isinstance(body, A.BagLit) and not body.items:
        return src.where(F.lit(False))
    return src.select(F.explode(column(body, env)).alias("v"))


def _reduced(pairs: DataFrame, r: A.Lam) -> DataFrame:
    """Keyed reduce.  Aggregates over the group are merged before the shuffle, also beside parts of the group that
    the reducer needs whole; of a group of which it takes one element only one is kept."""
    k, s = r.params
    flat = pairs.select(F.col("v._1").alias("k"), F.col("v._2").alias("x"))
    aggs: dict[str, F.Column] = {}
    known: dict[A.Node, str] = {}

    def own(f: A.Lam) -> tuple[F.Column | None, F.Column] | None:
        """(condition, value) of an element function that gives one element or none and needs nothing from around it."""
        if A.free(f) - {k}:
            return None
        env = {f.params[0]: F.col("x"), k: F.col("k")}
        test, body = None, f.body
        if isinstance(body, A.If) and body.no == A.BagLit(()):
            test, body = F.coalesce(column(body.test, env), F.lit(False)), body.yes
        return (test, column(body.items[0], env)) if isinstance(body, A.BagLit) and len(body.items) == 1 else None

    def spot(e: A.Node, c: F.Column) -> A.Node:
        if e not in known:
            known[e] = f"_a{len(aggs)}"
            aggs[known[e]] = c
        return A.Var(known[e])

    def only(test: F.Column | None, x: F.Column) -> F.Column:
        return x if test is None else F.when(test, x)

    def put(e: A.Node) -> A.Node:
        if isinstance(e, A.Call) and e.name in MERGEABLE and len(e.args) == 1 and (f := element_of(e.args[0], s)) and (got := own(f)):
            test, x = got
            if e.name == "count":
                return spot(e, F.count(F.lit(1)) if test is None else F.count_if(test))
            if e.name == "avg":
                return spot(e, F.avg(only(test, x)))
            m = MONOIDS[e.name]
            unit = only(test, m.unit(x))
            merged = m.merge(unit)
            return spot(e, merged if m.zero is None else F.coalesce(merged, m.zero()))
        if isinstance(e, A.Call) and e.name == "take1" and (f := element_of(e.args[0], s)) and (got := own(f)):
            some = F.any_value(only(got[0], F.struct(got[1].alias("x"))), F.lit(True))
            return spot(e, F.filter(F.array(some), lambda v: v.isNotNull()))
        if isinstance(e, (A.FlatMap, A.Var)) and s in A.free(e) and (f := element_of(e, s)) and (got := own(f)):
            return spot(e, collect_bag(got[1]) if got[0] is None else F.transform(F.collect_list(F.when(got[0], F.struct(got[1].alias("x")))), lambda v: v["x"]))
        if isinstance(e, A.FlatMap) and e.src == A.Var(s) and isinstance(e.f.body, A.FlatMap) and e.f.params[0] not in A.free(e.f.body.f):
            part = A.FlatMap(A.Lam(e.f.params, e.f.body.src), e.src)  # of the group only what the inner map goes over
            if s not in A.free(part.f) and (got := own(element_of(part, s))) is not None:
                return A.FlatMap(put(e.f.body.f), put(part))
        return A.rebuild(e, put) if s in A.free(e) else e

    body = put(r.body)
    taken = {name for e, name in known.items() if isinstance(e, A.Call) and e.name == "take1"}
    held = flat.groupBy("k").agg(*(c.alias(n) for n, c in aggs.items())) if aggs else flat.select("k").distinct()
    env = {k: F.col("k")} | {n: F.transform(n, lambda v: v["x"]) if n in taken else F.col(n) for n in aggs}
    return held.select(F.explode(column(body, env)).alias("v"))


def _grouped(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.col("v._1").alias("k"), F.col("v._2").alias("x")).groupBy("k").agg(collect_bag(F.col("x")).alias("bag"))


def _combined(n: A.CombinedReduce, src: DataFrame) -> DataFrame:
    """Partials as columns; Spark merges them before and after the one shuffle."""
    pairs = _flat_map(src, n.m)
    names = [f"p{i}" for i in range(len(n.c))]
    flat = pairs.select(F.col("v._1").alias("k"), *(F.col(f"v._2._{i + 1}").alias(p) for i, p in enumerate(names)))
    merged = []
    for p, m in zip(names, n.c):
        how = "sum" if m == "count" else m
        if how == "set":
            merged.append(F.array_distinct(F.flatten(F.collect_list(p))).alias(p))
        else:
            x = MONOIDS[how].merge(F.col(p))
            zero = MONOIDS[how].zero
            merged.append((x if zero is None else F.coalesce(x, zero())).alias(p))
    whole = flat.groupBy("k").agg(*merged).withColumn("merged", F.struct(*(F.col(p).alias(f"_{i + 1}") for i, p in enumerate(names))))
    k, s = n.r.params
    return whole.select(F.explode(column(n.r.body, {k: F.col("k"), s: F.col("merged")})).alias("v"))


def _cogroup(left: DataFrame, right: DataFrame, r: A.Lam) -> DataFrame:
    """One tagged union, one shuffle.  Null keys on the left stand alone, on the right they vanish."""
    alone = F.when(F.col("k").isNull(), F.monotonically_increasing_id()).otherwise(F.lit(-1))
    mixed = left.select("k", alone.alias("n"), F.col("v").alias("a"), F.lit(None).cast(right.schema["v"].dataType).alias("b"), F.lit(1).alias("tag")).unionByName(
        right.where("k IS NOT NULL").select("k", F.lit(-1).cast("long").alias("n"), F.lit(None).cast(left.schema["v"].dataType).alias("a"), F.col("v").alias("b"), F.lit(2).alias("tag"))
    )
    held = mixed.groupBy("k", "n").agg(F.collect_list(F.when(F.col("tag") == 1, F.struct("a"))).alias("xs"), F.collect_list(F.when(F.col("tag") == 2, F.struct("b"))).alias("ys"))
    xs, ys = r.params
    env = {xs: F.transform("xs", lambda s: s["a"]), ys: F.transform("ys", lambda s: s["b"])}
    return held.select(F.explode(column(r.body, env)).alias("v"))


def bag_value(fn: str, df: DataFrame) -> DataFrame:
    """An aggregate of a whole bag as a frame of one row."""
    return df.agg(over_array(fn, F.collect_list("v")).alias("value")) if fn in ("set",) else df.agg(MONOIDS[fn].merge(MONOIDS[fn].unit(F.col("v"))).alias("value")) if fn != "avg" else df.agg(F.avg("v").alias("value"))
