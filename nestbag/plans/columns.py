"""Expressions to Catalyst Columns: nested selects become higher-order functions, so rows never leave the JVM."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

from nestbag.lang import ast as A
from nestbag.operators.aggregates import over_array

#: Functions callable from query text; ``register_function`` adds more.
FUNCTIONS: dict[str, Callable[..., Column]] = {
    "abs": F.abs,
    "sqrt": F.sqrt,
    "size": lambda x: F.size(x).cast("long"),
    "first": lambda x: F.get(x, F.lit(0)),
    "distinct": F.array_distinct,
    "concat": lambda *x: F.concat(*(c.cast("string") for c in x)),
    "upper": F.upper,
    "lower": F.lower,
    "length": lambda x: F.length(x).cast("long"),
    "contains": F.array_contains,
    "floor": F.floor,
    "coalesce": F.coalesce,
    "union": F.concat,
    "take1": lambda x: F.slice(x, 1, 1),
    "present": lambda x: x.isNotNull(),
    "greatest": F.greatest,
    "least": F.least,
    "pow": F.pow,
    "round": lambda x, n=None: F.round(x, 0 if n is None else n),
    "year": F.year,
    "month": F.month,
}


def register_function(name: str, fn: Callable[..., Column]) -> None:
    """Make a Column macro callable by name; the interpreter needs its own entry for the same name."""
    FUNCTIONS[name] = fn


_OPS: dict[str, Callable[[Column, Column], Column]] = {
    "+": lambda a, b: a + b,
    "-": lambda a, b: a - b,
    "*": lambda a, b: a * b,
    "/": F.try_divide,
    "%": lambda a, b: F.try_mod(a, b) if hasattr(F, "try_mod") else a % F.nullif(b, F.lit(0)),
    "=": lambda a, b: a == b,
    "!=": lambda a, b: a != b,
    "<": lambda a, b: a < b,
    "<=": lambda a, b: a <= b,
    ">": lambda a, b: a > b,
    ">=": lambda a, b: a >= b,
    "and": lambda a, b: a & b,
    "or": lambda a, b: a | b,
}


class BindError(ValueError):
    """A name that is neither a table, a variable nor a function here."""


def bind_pattern(p: A.Node, value: Column, env: dict[str, Column]) -> dict[str, Column]:
    if isinstance(p, A.PVar):
        return env | {p.name: value}
    if isinstance(p, A.PTuple):
        for i, q in enumerate(p.items):
            env = bind_pattern(q, value[f"_{i + 1}"], env)
    elif isinstance(p, A.PRec):
        for name, q in p.items:
            env = bind_pattern(q, value[name], env)
    return env


def column(n: A.Node, env: dict[str, Column]) -> Column:
    """The Column of an expression whose variables are ``env``."""
    c = lambda e: column(e, env)
    match n:
        case A.Const(v):
            return F.lit(v)
        case A.Var(x):
            if x not in env:
                raise BindError(f"unknown name {x}")
            return env[x]
        case A.Field(e, x):
            return c(e)[x]
        case A.Index(e, i):
            return F.try_element_at(c(e), (c(i) + 1).cast("int")) if not isinstance(i, A.Const) or isinstance(i.value, int) else c(e)[i.value]
        case A.Call(f, args):
            if f in A.AGGREGATES and len(args) == 1:
                return over_array(f, c(args[0]))
            if f not in FUNCTIONS:
                raise BindError(f"unknown function {f}")
            return FUNCTIONS[f](*map(c, args))
        case A.Op("not", (e,)):
            return ~c(e)
        case A.Op("neg", (e,)):
            return -c(e)
        case A.Op(op, (a, b)):
            return _OPS[op](c(a), c(b))
        case A.If(t, A.BagLit(items), A.BagLit(())) if items:
            return F.filter(F.array(*map(c, items)), lambda _: F.coalesce(c(t), F.lit(False)))
        case A.If(t, a, b):
            return F.when(c(t), c(a)).otherwise(c(b))
        case A.Rec(items):
            return F.struct(*(c(e).alias(k) for k, e in items))
        case A.Tup(items):
            return F.struct(*(c(e).alias(f"_{i + 1}") for i, e in enumerate(items)))
        case A.BagLit(items) | A.ListLit(items):
            return F.array(*map(c, items))
        case A.MapLit(items):
            return F.create_map(*(c(x) for kv in items for x in kv))
        case A.Let(x, v, b):
            return column(b, env | {x: c(v)})
        case A.Quant(kind, x, d, p):
            fn = F.exists if kind == "some" else F.forall
            return fn(c(d), lambda v: F.coalesce(column(p, env | {x: v}), F.lit(False)))
        case A.FlatMap(f, src):
            (x,) = f.params
            if isinstance(f.body, A.BagLit) and len(f.body.items) == 1:
                return F.transform(c(src), lambda v: column(f.body.items[0], env | {x: v}))
            if isinstance(f.body, A.If) and f.body.no == A.BagLit(()) and isinstance(f.body.yes, A.BagLit) and len(f.body.yes.items) == 1:
                kept = F.filter(c(src), lambda v: F.coalesce(column(f.body.test, env | {x: v}), F.lit(False)))
                return kept if f.body.yes.items[0] == A.Var(x) else F.transform(kept, lambda v: column(f.body.yes.items[0], env | {x: v}))
            return F.flatten(F.transform(c(src), lambda v: column(f.body, env | {x: v})))
        case A.BagUnion(a, b):
            return F.concat(c(a), c(b))
        case A.Distinct(src):
            return F.array_distinct(c(src))
        case A.Select():
            return _select(n, env)
    raise BindError(f"{type(n).__name__} cannot stand inside a row")


def _select(n: A.Select, env: dict[str, Column]) -> Column:
    """A select over arrays of the row."""
    if n.group:
        raise BindError("a grouping select inside a row must be simplified first")
    parts = A.conjuncts(n.where)
    keyed = bool(n.order)

    def made(e: dict[str, Column]) -> Column:
        head = column(n.head, e)
        return F.struct(*(column(k, e).alias(f"k{i}") for i, (k, _) in enumerate(n.order)), head.alias("h")) if keyed else head

    def level(i: int, e: dict[str, Column], left: list[A.Node], bound: set[str]) -> Column:
        b = n.binds[i]
        bag = column(b.domain, e)
        bound = bound | set(A.pattern_vars(b.pattern))
        waiting = {v for x in n.binds for v in A.pattern_vars(x.pattern)} - bound
        now = [p for p in left if not A.free(p) & waiting]
        later = [p for p in left if p not in now]
        if now:
            test = A.conjoin(now)
            bag = F.filter(bag, lambda v: F.coalesce(column(test, bind_pattern(b.pattern, v, e)), F.lit(False)))
        if i + 1 == len(n.binds):
            return F.transform(bag, lambda v: made(bind_pattern(b.pattern, v, e)))
        return F.flatten(F.transform(bag, lambda v: level(i + 1, bind_pattern(b.pattern, v, e), later, bound)))

    out = level(0, env, parts, set())
    if n.distinct:
        out = F.array_distinct(out)
    if keyed:

        def compare(x, y):
            sign = None
            for i in range(len(n.order) - 1, -1, -1):
                up = -1 if not n.order[i][1] else 1
                rest = sign if sign is not None else F.when(x["h"] < y["h"], -1).when(x["h"] > y["h"], 1).otherwise(0)
                sign = F.when(x[f"k{i}"] < y[f"k{i}"], up).when(x[f"k{i}"] > y[f"k{i}"], -up).otherwise(rest)
            return sign

        out = F.transform(F.array_sort(out, compare), lambda v: v["h"])
        if n.limit is not None:
            out = F.slice(out, 1, n.limit)
    return out
