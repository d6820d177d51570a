"""From a simplified query to a DataFrame.

The bindings of a select make a *frame*: a DataFrame with one struct column per
variable, joined in the order that the greedy contraction of the query graph
gives.  A nested select over tables becomes a *bag*, attached to the frame
whose variables its equality conditions use: its rows are grouped by the inner
side of those conditions first, so that outer rows never multiply, and outer
rows without partners keep an empty bag.  If all that is asked of the bag is an
aggregate, only the aggregate is attached.  Everything else of the nested
select is evaluated over the bag in memory, by higher-order functions.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestbag.lang import ast as A
from nestbag.lang.parser import parse
from nestbag.operators.aggregates import MONOIDS, collect_bag
from nestbag.operators.physical import estimated_bytes, fits
from nestbag.plans.columns import BindError, column
from nestbag.plans.combine import analyze
from nestbag.plans.cost import CostConfig, Stats
from nestbag.plans.graph import QueryGraph
from nestbag.plans.simplify import simplify

Tables = dict[str, DataFrame]
#: For a variable, what is computed from it alone before its bags are unnested: the field and its expression.
Early = dict[str, list[tuple[str, A.Node]]]


@dataclass
class Plan:
    """What was decided, for explain: rules fired, contraction moves, attached bags, observed sizes."""

    rules: list[str] = field(default_factory=list)
    moves: list[str] = field(default_factory=list)
    attached: list[str] = field(default_factory=list)
    observed: list[tuple[str, float, float]] = field(default_factory=list)  # move, estimated and observed rows


@dataclass
class _Context:
    tables: Tables
    cfg: CostConfig
    plan: Plan
    stats: Stats | None = None
    allow_cross: bool = False
    adaptive: bool = False
    disable: frozenset[str] = frozenset()

    def with_tables(self, tables: Tables, plan: Plan | None = None) -> "_Context":
        return _Context(tables, self.cfg, plan or self.plan, None, self.allow_cross, self.adaptive, self.disable)

    def statistics(self) -> Stats:
        if self.stats is None:
            self.stats = Stats.from_tables(self.tables)
        return self.stats


def run_query(text: str, tables: Tables, **options) -> DataFrame:
    """Parse, simplify, derive and lower a query; a record head gives its fields as columns, any other ``value``."""
    return compile_query(parse(text), tables, **options)


def compile_query(n: A.Node, tables: Tables, *, cfg: CostConfig | None = None, plan: Plan | None = None, allow_cross: bool = False, stats: Stats | None = None, adaptive: bool = False, disable: frozenset[str] = frozenset()) -> DataFrame:
    """The lazy frame of a query.

    Each select that has a form in the algebra is rewritten there; if that
    turns its join into one pass over its source, the algebra is lowered, and
    otherwise joins and bags are derived from the query graph.  ``disable``
    names rewrite rules that stay off.

    ``adaptive`` executes the contraction move by move: each join's result is
    stored, its rows and bytes replace the estimates, and the next move is
    chosen from them.
    """
    ctx = _Context(dict(tables), cfg or CostConfig(), plan if plan is not None else Plan(), stats, allow_cross, adaptive, frozenset(disable))
    return _query(n, ctx)


def compile_select(n: A.Select, tables: Tables) -> DataFrame:
    return compile_query(n, tables)


def _query(n: A.Node, ctx: _Context) -> DataFrame:
    if isinstance(n, A.Let):
        value = _query(n.value, ctx)
        return _query(n.body, ctx.with_tables(ctx.tables | {n.name: value}))
    if isinstance(n, A.Scan):
        from nestbag.sources.readers import source

        spark = next(iter(ctx.tables.values())).sparkSession if ctx.tables else None
        return source(spark, n.format, n.uri, **dict(n.options))
    if isinstance(n, A.Fix):
        return _fix(n, ctx)
    if isinstance(n, A.Var) and n.name in ctx.tables:
        return ctx.tables[n.name]
    if isinstance(n, A.Select):
        return _top_select(n, ctx)
    if isinstance(n, A.Call) and n.name == "union" and len(n.args) == 2:
        return _query(n.args[0], ctx).unionByName(_query(n.args[1], ctx))
    if isinstance(n, A.Call) and n.name in A.AGGREGATES and len(n.args) == 1:
        src = _query(n.args[0], ctx)
        x = F.col(src.columns[0]) if len(src.columns) == 1 else F.struct(*src.columns)
        return src.agg(_declared(n.name, x).alias("value"))
    raise BindError("the outermost expression must be a query over tables")


def _fix(n: A.Fix, ctx: _Context) -> DataFrame:
    from nestbag.operators.fixpoint import fixpoint

    def step(state: DataFrame) -> DataFrame:
        plan = Plan()
        out = _query(n.body, ctx.with_tables(ctx.tables | {n.name: state}, plan))
        if not ctx.plan.rules:
            ctx.plan.rules += plan.rules
        if set(out.columns) != {"_1", "_2"}:
            raise BindError("the body of a repetition must yield pairs of a value and a flag")
        kind = out.schema["_1"].dataType.typeName()
        value = [F.col("_1.*")] if kind == "struct" else [F.col("_1").alias("value")]
        return out.select(*value, F.col("_2").alias("_changed"))

    return fixpoint(_query(n.init, ctx), step, limit=n.limit).df


# --- frames -------------------------------------------------------------------


def _element(df: DataFrame, v: str) -> DataFrame:
    """The table's rows as one column; a table with the single column ``value`` holds bare values."""
    if df.columns == ["value"]:
        return df.select(F.col("value").alias(v))
    return df.select(F.struct(*df.columns).alias(v))


def _is_table(b: A.Bind, ctx: _Context, bound: set[str]) -> bool:
    return isinstance(b.domain, A.Var) and b.domain.name in ctx.tables and b.domain.name not in bound


def _over_tables(e: A.Node, ctx: _Context) -> bool:
    return isinstance(e, A.Select) and any(_is_table(b, ctx, set()) for b in e.binds)


def _select_nodes(e: A.Node) -> list[A.Select]:
    """All selects below ``e``, outermost first."""
    return [x for x in A.walk(e) if isinstance(x, A.Select)]


def _needed(e_list: list[A.Node], v: str) -> set[str] | None:
    """Fields of ``v`` that the expressions read; None if it is used whole."""
    from nestbag.plans.rewrite import _fields_of

    out: set[str] = set()
    for e in e_list:
        got = _fields_of(e, v)
        if got is None:
            return None
        out |= got
    return out


def _frame(q: A.Select, ctx: _Context, leave: set[str] = frozenset()) -> tuple[DataFrame, A.Select]:
    """The frame of the bindings of ``q`` (but for the variables in ``leave``), with the bags of nested selects
    attached, all conditions applied that can be; and ``q`` with its nested selects replaced by bag variables."""
    binds = [b for b in q.binds if A.pattern_vars(b.pattern)[0] not in leave]
    for b in binds:
        if not isinstance(b.pattern, A.PVar):
            raise BindError("patterns must be removed before derivation")
    q, early = _before_unnests(q, binds, ctx)
    binds = [b for b in q.binds if A.pattern_vars(b.pattern)[0] not in leave]
    names = {b.pattern.name for b in binds}
    parts = A.conjuncts(q.where)
    plain = [c for c in parts if not any(_over_tables(x, ctx) for x in A.walk(c)) and A.free(c) & names and A.free(c) <= names | set(ctx.tables)]
    rest = [c for c in parts if c not in plain]
    # Join the table variables and unnest the dependent ones in the order of the greedy contraction.
    ordinary = [b for b in binds if not any(_over_tables(x, ctx) for x in A.walk(b.domain))]
    shape = A.Select(q.head, tuple(ordinary), A.conjoin([c for c in plain if A.free(c) <= {b.pattern.name for b in ordinary}]))
    graph = QueryGraph.build(shape, set(ctx.tables), ctx.statistics(), ctx.cfg)
    domains = {b.pattern.name: b.domain for b in ordinary}
    filters = _filters(shape)
    known: dict[tuple, DataFrame] = {}
    if ctx.adaptive:
        _contract_adaptively(graph, domains, filters, ctx, known, early)
    tree = graph.derive(ctx.cfg)
    ctx.plan.moves += graph.moves
    df = _joined(tree, domains, filters, ctx, known, early)
    for c in graph.residues:
        df = df.where(column(c, _env(df)))
    # Attach the bags of nested selects whose conditions use this frame.
    todo = A.Select(q.head, q.binds, A.conjoin(rest), q.group, q.order, q.limit, q.distinct)
    if early:
        df, todo = _apart(df, todo, early)
    df, todo = _attach_all(df, todo, names, ctx)
    # Domains that held nested selects can be unnested now.
    for b in todo.binds:
        v = b.pattern.name
        if v in names and v not in df.columns:
            df = df.select("*", F.explode(column(b.domain, _env(df))).alias(v))
    late = []
    for c in A.conjuncts(todo.where):
        if A.free(c) <= set(df.columns):
            df = df.where(column(c, _env(df)))
        else:
            late.append(c)
    return df, A.Select(todo.head, tuple(b for b in todo.binds if b.pattern.name in leave), A.conjoin(late), todo.group, todo.order, todo.limit, todo.distinct)


def _before_unnests(q: A.Select, binds: list[A.Bind], ctx: _Context) -> tuple[A.Select, Early]:
    """Aggregates over bags of one variable whose bags are unnested too become fields of that variable, which are
    computed once before the unnest; else each element would bring the whole bag along and fold it again."""
    early: Early = {}
    for b in binds:
        v = b.pattern.name
        if not any(v in A.free(x.domain) for x in binds) or not isinstance(_kind(v, binds, ctx), T.StructType):
            continue

        def once(e: A.Node, v: str = v) -> A.Node:
            if v not in A.free(e) or v in _binds(e):
                return e
            if isinstance(e, A.Call) and e.name in A.AGGREGATES and len(e.args) == 1 and isinstance(e.args[0], A.Select) and A.free(e) == {v} and not any(_over_tables(x, ctx) for x in A.walk(e)):
                known = {x: n for n, x in early.setdefault(v, [])}
                if e not in known:
                    known[e] = A.fresh("_bag_early")
                    early[v].append((known[e], e))
                return A.Field(A.Var(v), known[e])
            return A.rebuild(e, once)

        q = A.Select(once(q.head), tuple(A.Bind(x.pattern, once(x.domain)) for x in q.binds), once(q.where) if q.where else None, q.group, tuple((once(k), d) for k, d in q.order), q.limit, q.distinct)
    return q, early


def _binds(e: A.Node) -> set[str]:
    """Names that a node binds itself."""
    if isinstance(e, A.Select):
        return {v for b in e.binds for v in A.pattern_vars(b.pattern)} | (set(A.pattern_vars(e.group.pattern)) if e.group else set())
    return set(e.params) if isinstance(e, A.Lam) else {e.name} if isinstance(e, (A.Let, A.Fix, A.Quant)) else set()


def _kind(v: str, binds: list[A.Bind], ctx: _Context) -> T.DataType | None:
    """The type of a variable that ranges over a table or a field of such a one; None if that can't be told."""
    d = next((b.domain for b in binds if b.pattern.name == v), None)
    if isinstance(d, A.Var) and d.name in ctx.tables:
        s = ctx.tables[d.name].schema
        return s if s.names != ["value"] else s["value"].dataType
    if isinstance(d, A.Field) and isinstance(d.of, A.Var):
        of = _kind(d.of.name, binds, ctx)
        bag = of[d.name].dataType if isinstance(of, T.StructType) and d.name in of.names else None
        return bag.elementType if isinstance(bag, T.ArrayType) else None
    return None


def _with_early(df: DataFrame, v: str, early: Early) -> DataFrame:
    added = [(n, column(e, _env(df))) for n, e in early.get(v, ())]
    for n, x in added:
        df = df.withColumn(v, F.col(f"`{v}`").withField(f"`{n}`", x))
    return df


def _apart(df: DataFrame, q: A.Select, early: Early) -> tuple[DataFrame, A.Select]:
    """The early fields as columns of their own, as bags are, so that a variable that is used whole is as it was."""
    added = {(v, n) for v, found in early.items() for n, _ in found}
    out = [F.col(f"`{c}`").dropFields(*(f"`{n}`" for n, _ in early[c])).alias(c) if early.get(c) else F.col(f"`{c}`") for c in df.columns]
    df = df.select(*out, *(F.col(f"`{v}`")[n].alias(n) for v, n in sorted(added)))
    swap = lambda e: A.Var(e.name) if isinstance(e, A.Field) and isinstance(e.of, A.Var) and (e.of.name, e.name) in added else A.rebuild(e, swap)
    return df, A.Select(swap(q.head), tuple(A.Bind(b.pattern, swap(b.domain)) for b in q.binds), swap(q.where) if q.where else None, q.group, tuple((swap(k), d) for k, d in q.order), q.limit, q.distinct)


def _filters(q: A.Select) -> dict[str, list[A.Node]]:
    from nestbag.plans.graph import classify

    return classify(q.where, {b.pattern.name for b in q.binds}).filters


def _env(df: DataFrame) -> dict[str, Column]:
    return {c: F.col(f"`{c}`") for c in df.columns}


def _contract_adaptively(graph: QueryGraph, domains: dict, filters: dict, ctx: _Context, known: dict[tuple, DataFrame], early: Early) -> None:
    """Carry out every move but the last at once, and give its node the size that was observed."""
    from nestbag.storage import written

    while len(graph.nodes) > 2 and graph.step(ctx.cfg):
        node = graph.nodes[-1]
        stored = written(_joined(node.plan, domains, filters, ctx, known, early), "contracted")
        known[node.plan] = stored
        rows = float(stored.count())
        ctx.plan.observed.append((graph.moves[-1], node.rows, rows))
        node.rows, node.bytes = max(rows, 1.0), float(min(estimated_bytes(stored), 1 << 50))


def _joined(tree: tuple, domains: dict[str, A.Node], filters: dict[str, list[A.Node]], ctx: _Context, known: dict[tuple, DataFrame] | None = None, early: Early | None = None) -> DataFrame:
    known, early = known or {}, early or {}
    if tree in known:
        return known[tree]
    how = tree[0]
    if how == "leaf":
        v = tree[1]
        d = domains[v]
        if not (isinstance(d, A.Var) and d.name in ctx.tables):
            raise BindError(f"the domain of {v} is not a table")
        df = _with_early(_element(ctx.tables[d.name], v), v, early)
        for f in filters.get(v, []):
            df = df.where(column(f, _env(df)))
        return df
    left = _joined(tree[1], domains, filters, ctx, known, early)
    if how == "unnest":
        v = tree[2][1]
        df = _with_early(left.select("*", F.explode(column(domains[v], _env(left))).alias(v)), v, early)
        tests = [A.Op("=", (e.left, e.right)) for e in (*tree[3], *tree[4])] + filters.get(v, [])
    else:
        right = _joined(tree[2], domains, filters, ctx, known, early)
        on = []
        for e in tree[3]:
            a, b = (e.left, e.right) if A.free(e.left) <= set(left.columns) else (e.right, e.left)
            on.append((column(a, _env(left)), column(b, _env(right))))
        if not on and not ctx.allow_cross:
            raise BindError("the query is a cross product; pass allow_cross=True to run it")
        x = left.select("*", *(a.alias(f"_a{i}") for i, (a, _) in enumerate(on)))
        y = right.select("*", *(b.alias(f"_b{i}") for i, (_, b) in enumerate(on)))
        if how == "replicated" and estimated_bytes(right) <= ctx.cfg.max_broadcast:
            y = F.broadcast(y)
        test = None
        for i in range(len(on)):
            t = F.col(f"_a{i}") == F.col(f"_b{i}")
            test = t if test is None else test & t
        df = (x.crossJoin(y) if test is None else x.join(y, test)).select(*left.columns, *right.columns)
        tests = [A.Op("=", (e.left, e.right)) for e in tree[4]]
    for t in tests:
        df = df.where(column(t, _env(df)))
    return df


def _attach_all(df: DataFrame, q: A.Select, names: set[str], ctx: _Context) -> tuple[DataFrame, A.Select]:
    while True:
        found = None
        for place in [*([q.where] if q.where else []), q.head, *(k for k, _ in q.order), *(b.domain for b in q.binds)]:
            for s in _select_nodes(place):
                if _over_tables(s, ctx) and _belongs(s, place, names, set(df.columns), ctx):
                    found = s
                    break
            if found:
                break
        apart = None
        if not found:
            found, apart = _loose(q, set(df.columns), ctx)
            if not found:
                return df, q
        apart = apart or _separated(found, ctx)
        if apart != found:
            replaced = lambda e: apart if e == found else None  # noqa: E731, B023
        else:
            df, name, replaced = _attach(df, found, q, names, ctx)
        swap = lambda e: replaced(e) if replaced(e) is not None else A.rebuild(e, swap)  # noqa: E731, B023
        q = A.Select(swap(q.head), tuple(A.Bind(b.pattern, swap(b.domain)) for b in q.binds), swap(q.where) if q.where else None, q.group, tuple((swap(k), d) for k, d in q.order), q.limit, q.distinct)


def _loose(q: A.Select, columns: set[str], ctx: _Context) -> tuple[A.Select | None, A.Select | None]:
    """A nested select that uses this frame's variables, but in no equality: its tables become bags of their own
    (which must be small), over which it is evaluated in each row.  The select and its new form, or nothing."""
    for place in [*([q.where] if q.where else []), q.head, *(k for k, _ in q.order), *(b.domain for b in q.binds)]:
        for s in _select_nodes(place):
            own = [b for b in s.binds if _is_table(b, ctx, set())]
            outer = A.free(s) - set(ctx.tables) - {"_"}
            if own and outer and outer <= columns and not _edges_to(s, columns, ctx):
                binds = [A.Bind(b.pattern, A.Select(A.Var(w), (A.Bind(A.PVar(w), b.domain),))) if b in own else b for b in s.binds for w in [A.fresh("w")]]
                return s, A.Select(s.head, tuple(binds), s.where, s.group, s.order, s.limit, s.distinct)
    return None, None


def _separated(s: A.Select, ctx: _Context) -> A.Select:
    """Tables of a nested select that no equality links to its first one get a bag of their own: the binding's
    domain becomes a select with the conditions on that variable alone, so no product of tables is formed."""
    own = [b for b in s.binds if _is_table(b, ctx, set())]
    if len(own) < 2:
        return s
    linked = {own[0].pattern.name}
    grown = True
    while grown:
        grown = False
        for b in own:
            v = b.pattern.name
            if v not in linked and any(isinstance(c, A.Op) and c.op == "=" and v in A.free(c) and A.free(c) & linked for c in A.conjuncts(s.where)):
                linked.add(v)
                grown = True
    parts, binds, moved = A.conjuncts(s.where), [], []
    names = _local(s, ctx)
    for b in s.binds:
        v = b.pattern.name
        if b in own and v not in linked:
            mine = [c for c in parts if A.free(c) & names == {v}]
            moved += mine
            w = A.fresh(v)
            where = A.conjoin([A.substitute(c, {v: A.Var(w)}) for c in mine])
            binds.append(A.Bind(b.pattern, A.Select(A.Var(w), (A.Bind(A.PVar(w), b.domain),), where)))
        else:
            binds.append(b)
    if not moved and linked == {b.pattern.name for b in own}:
        return s
    return A.Select(s.head, tuple(binds), A.conjoin([c for c in parts if c not in moved]), s.group, s.order, s.limit, s.distinct)


def _local(s: A.Select, ctx: _Context) -> set[str]:
    return {v for b in s.binds for v in A.pattern_vars(b.pattern)}


def _edges_to(s: A.Select, outer: set[str], ctx: _Context) -> list[tuple[A.Node, A.Node, A.Node]]:
    """(conjunct, inner side, outer side) of the equalities between table variables of ``s`` and ``outer``."""
    mine = {b.pattern.name for b in s.binds if _is_table(b, ctx, set())}
    out = []
    for c in A.conjuncts(s.where):
        if isinstance(c, A.Op) and c.op == "=" and not any(isinstance(x, A.Select) for x in A.walk(c)):
            for a, b in (c.args, c.args[::-1]):
                if A.free(a) and A.free(a) <= mine and A.free(b) and A.free(b) <= outer:
                    out.append((c, a, b))
                    break
    return out


def _belongs(s: A.Select, place: A.Node, names: set[str], columns: set[str], ctx: _Context) -> bool:
    """The bag of ``s`` can be attached to this frame: it has equalities with the frame's variables, and none with
    variables bound between the frame and ``s``; or it uses no variables at all."""
    inner = {v for x in A.walk(place) if isinstance(x, A.Select) and x is not s and s in list(A.walk(x)) for v in _local(x, ctx)}
    if _edges_to(s, inner, ctx):
        return False
    outer = A.free(s) - set(ctx.tables) - {"_"}
    return bool(_edges_to(s, columns, ctx)) or not outer


def _attach(df: DataFrame, s: A.Select, q: A.Select, names: set[str], ctx: _Context):
    """Group the nested select's rows by the inner side of its equalities and join them to the frame."""
    edges = _edges_to(s, set(df.columns), ctx)
    join_parts = [c for c, _, _ in edges]
    local = _local(s, ctx)
    # Bindings that only depend on the select's own tables and their fields belong to the bag's rows.
    inside: list[A.Bind] = []
    known: set[str] = set()
    for b in s.binds:
        over = any(_over_tables(x, ctx) for x in A.walk(b.domain))
        if _is_table(b, ctx, known) or not over and A.free(b.domain) & known and A.free(b.domain) <= known and len(s.binds) == 1:
            inside.append(b)
            known.add(b.pattern.name)
    outside = [b for b in s.binds if b not in inside]
    rest = [c for c in A.conjuncts(s.where) if c not in join_parts]
    nested = lambda c: [x for x in A.walk(c) if _over_tables(x, ctx)]
    own = [c for c in rest if A.free(c) - set(ctx.tables) <= known and all(not A.free(x) - set(ctx.tables) - known or _edges_to(x, known, ctx) for x in nested(c))]
    residue = [c for c in rest if c not in own]
    head_inside = A.free(s.head) - set(ctx.tables) <= known and not outside and not residue
    sub = A.Select(s.head, tuple(inside), A.conjoin(own))
    frame, left = _frame(sub, ctx)
    keys = [column(a, _env(frame)).alias(f"_k{i}") for i, (_, a, _) in enumerate(edges)]
    number = len(ctx.plan.attached)
    name = f"_bag{number}"
    calls = _aggregate_uses(q, s)
    simple = head_inside and not (s.order or s.limit is not None or s.distinct) and calls is not None and not left.where
    if simple:
        aggs = {f"{name}_{fn}": (fn, column(left.head, _env(frame))) for fn in calls}
        spec = frame.select(*keys, *(x.alias(n) for n, (_, x) in aggs.items()))
        for i in range(len(edges)):
            spec = spec.where(F.col(f"_k{i}").isNotNull())
        right = spec.groupBy(*(f"_k{i}" for i in range(len(edges)))).agg(*(_declared(fn, F.col(n)).alias(n) for n, (fn, _) in aggs.items()))
        made = list(aggs)
        ctx.plan.attached.append(f"{name}: {', '.join(calls)} by {len(edges)} key(s)")
    else:
        if head_inside and not (s.order or s.limit is not None or s.distinct):
            element = column(left.head, _env(frame))
        else:
            reads = [s.head, *residue, *(k for k, _ in s.order), *(b.domain for b in outside)]
            extra = [c for c in frame.columns if c.startswith("_bag")]
            pieces = []
            for v in [b.pattern.name for b in inside]:
                fields = _needed(reads + [left.head], v)
                whole = frame.schema[v].dataType.typeName() != "struct"
                pieces.append(F.col(v) if fields is None or whole or not fields else F.struct(*(F.col(f"{v}.{f}").alias(f) for f in sorted(fields))).alias(v))
            element = F.struct(*pieces, *(F.col(c) for c in extra))
        spec = frame.select(*keys, element.alias(name))
        for i in range(len(edges)):
            spec = spec.where(F.col(f"_k{i}").isNotNull())
        right = spec.groupBy(*(f"_k{i}" for i in range(len(edges)))).agg(collect_bag(F.col(name)).alias(name))
        made = [name]
        ctx.plan.attached.append(f"{name}: bag by {len(edges)} key(s)")
    sides = [column(b, _env(df)) for _, _, b in edges]
    x = df.select("*", *(c.alias(f"_o{i}") for i, c in enumerate(sides)))
    test = None
    for i in range(len(edges)):
        t = F.col(f"_o{i}") == F.col(f"_k{i}")
        test = t if test is None else test & t
    small = estimated_bytes(right) <= ctx.cfg.max_broadcast
    if test is None and not simple and not fits(frame, ctx.cfg.max_broadcast):
        raise BindError("a nested bag that no condition links to its query is too large to stand in every row; link or aggregate it")
    joined = x.crossJoin(F.broadcast(right)) if test is None else x.join(F.broadcast(right) if small else right, test, "left")
    filled = []
    for m in made:
        if simple:
            fn = m.rsplit("_", 1)[1]
            zero = MONOIDS[fn].zero if fn != "avg" else None
            filled.append((F.col(m) if zero is None else F.coalesce(F.col(m), zero())).alias(m))
        else:
            filled.append(F.coalesce(F.col(m), F.array().cast(right.schema[m].dataType)).alias(m))
    out = joined.select(*df.columns, *filled)

    def replaced(e: A.Node) -> A.Node | None:
        if simple:
            if isinstance(e, A.Call) and e.name in A.AGGREGATES and e.args == (s,):
                return A.Var(f"{name}_{e.name}")
            return None
        if e != s:
            return None
        if head_inside and not (s.order or s.limit is not None or s.distinct):
            return A.Var(name)
        member = A.fresh("m")
        env = {b.pattern.name: A.Field(A.Var(member), b.pattern.name) for b in inside}
        env |= {c: A.Field(A.Var(member), c) for c in frame.columns if c.startswith("_bag")}
        put = lambda t: A.substitute(t, env)
        swap_in = _Swap(s, sub, left)
        head = put(swap_in(s.head))
        binds = (A.Bind(A.PVar(member), A.Var(name)), *(A.Bind(b.pattern, put(b.domain)) for b in outside))
        return A.Select(head, binds, A.conjoin([put(c) for c in residue]), None, tuple((put(k), d) for k, d in s.order), s.limit, s.distinct)

    return out, name, replaced


class _Swap:
    """The head of a nested select after its own nested selects became bags of its frame."""

    def __init__(self, s: A.Select, sub: A.Select, left: A.Select):
        self.before, self.after = sub.head, left.head

    def __call__(self, e: A.Node) -> A.Node:
        return self.after if e == self.before else e


def _aggregate_uses(q: A.Select, s: A.Select) -> list[str] | None:
    """Aggregates that are all ``q`` asks of ``s``; None if the bag itself is used."""
    out: list[str] = []

    def visit(e: A.Node) -> bool:
        if isinstance(e, A.Call) and e.name in A.AGGREGATES and e.args == (s,):
            if e.name not in out:
                out.append(e.name)
            return True
        return e != s and all(visit(c) for c in A.children(e))

    return out if visit(q) and out else None


def _declared(fn: str, x: Column) -> Column:
    if fn == "avg":
        return F.avg(x)
    if fn == "count":
        return F.count(F.lit(1))
    m = MONOIDS[fn]
    y = m.merge(m.unit(x))
    return y if m.zero is None else F.coalesce(y, m.zero())


# --- the outermost select -------------------------------------------------------


def _top_select(q: A.Select, ctx: _Context) -> DataFrame:
    from nestbag.plans.algebra import optimised  # which lowers selects by this module
    from nestbag.plans.lower import flat_rows, to_dataframe

    q = simplify(q, ("R2", "R3", "R5"), ctx.plan.rules)
    if not isinstance(q, A.Select):
        return _query(q, ctx)
    found = optimised(q, set(ctx.tables), ctx.disable)
    if found is not None:
        ctx.plan.rules += found.rules
        if found.single_pass:
            return flat_rows(to_dataframe(found.after, ctx.tables, joined=True))
    if any(isinstance(b.domain, (A.Scan, A.Fix, A.Let)) for b in q.binds):
        tables, binds = dict(ctx.tables), []
        for b in q.binds:
            if isinstance(b.domain, (A.Scan, A.Fix, A.Let)):
                t = A.fresh("scan")
                tables[t] = _query(b.domain, ctx)
                binds.append(A.Bind(b.pattern, A.Var(t)))
            else:
                binds.append(b)
        ctx = ctx.with_tables(tables)
        q = A.Select(q.head, tuple(binds), q.where, q.group, q.order, q.limit, q.distinct)
    plain = [b for b in q.binds if isinstance(b.domain, A.Select) and _over_tables(b.domain, ctx)]
    if plain:  # a domain that could not be unrolled (distinct, ordered, limited or grouped) is a table of its own
        tables, binds = dict(ctx.tables), []
        for b in q.binds:
            if b in plain and not A.free(b.domain) - set(ctx.tables):
                t = A.fresh("sub")
                tables[t] = _query(b.domain, ctx)
                binds.append(A.Bind(b.pattern, A.Var(t)))
            else:
                binds.append(b)
        ctx = ctx.with_tables(tables)
        q = A.Select(q.head, tuple(binds), q.where, q.group, q.order, q.limit, q.distinct)
    if q.group:
        return _grouped(q, ctx)
    df, left = _frame(q, ctx)
    if left.where:
        raise BindError("a condition uses a name that is not in scope")
    return _finish(df, left, _env(df))


def _finish(df: DataFrame, q: A.Select, env: dict[str, Column]) -> DataFrame:
    head = column(q.head, env)
    keys = [column(k, env).alias(f"_o{i}") for i, (k, _) in enumerate(q.order)]
    out = df.select(head.alias("_head"), *keys)
    if q.distinct:
        out = out.dropDuplicates(["_head"])
    if q.order:
        kind = out.schema["_head"].dataType.typeName()
        tie = [F.col("_head")] if kind != "map" else []
        out = out.orderBy(*(F.col(f"_o{i}").desc_nulls_last() if d else F.col(f"_o{i}").asc_nulls_first() for i, (_, d) in enumerate(q.order)), *tie)
        if q.limit is not None:
            out = out.limit(q.limit)
    if isinstance(out.schema["_head"].dataType, T.StructType):
        return out.select("_head.*")
    return out.select(F.col("_head").alias("value"))


def _grouped(q: A.Select, ctx: _Context) -> DataFrame:
    """Grouping: aggregates of lifted variables are computed by the group-by itself; a variable that escapes is
    collected."""
    key = q.group.key
    parts = list(key.items) if isinstance(key, A.Tup) else [e for _, e in key.items] if isinstance(key, A.Rec) else [key]
    df, left = _frame(A.Select(A.Tup(tuple(parts)), q.binds, q.where), ctx)  # a key may be a query itself
    if left.where:
        raise BindError("a condition uses a name that is not in scope")
    names = [b.pattern.name for b in q.binds]
    env = _env(df)
    parts = list(left.head.items)
    keys = [column(e, env).alias(f"_k{i}") for i, e in enumerate(parts)]
    whole = [q.head, *([q.group.having] if q.group.having else []), *(k for k, _ in q.order)]
    aggs: dict[str, Column] = {}
    spots: dict[A.Node, str] = {}
    bound: dict[str, A.Node] = {}
    pattern = q.group.pattern
    key_vars = set(A.pattern_vars(pattern))
    for v in names:
        if v in key_vars:
            continue
        escapes = False
        for e in whole:
            uses = analyze(e, v)
            if uses is None or any(not _flat_use(u) for u in uses):
                escapes = True
                continue
            for u in uses:
                if u.node not in spots:
                    n = f"_g{len(aggs)}"
                    aggs[n] = _group_aggregate(u, v, env)
                    spots[u.node] = n
        if escapes:
            n = f"_g{len(aggs)}"
            aggs[n] = collect_bag(env[v])
            bound[v] = A.Var(n)
    if any("_group" in A.free(e) for e in whole):
        aggs["_group"] = F.collect_list(F.struct(*(env[v].alias(v) for v in names)))
    grouped = df.groupBy(*keys).agg(*(c.alias(n) for n, c in aggs.items()) if aggs else [F.count(F.lit(1)).alias("_n")])
    out_env = _env(grouped)
    key_value: dict[str, A.Node] = {}
    if isinstance(pattern, A.PVar):
        if isinstance(key, (A.Tup, A.Rec)):
            labels = [k for k, _ in key.items] if isinstance(key, A.Rec) else [f"_{i + 1}" for i in range(len(parts))]
            key_value[pattern.name] = A.Rec(tuple((x, A.Var(f"_k{i}")) for i, x in enumerate(labels)))
        else:
            key_value[pattern.name] = A.Var("_k0")
    elif isinstance(pattern, A.PTuple) and isinstance(key, A.Tup):
        for i, p in enumerate(pattern.items):
            for name, e in _project(p, A.Var(f"_k{i}")).items():
                key_value[name] = e
    else:
        key_value |= _project(pattern, A.Var("_k0") if not isinstance(key, (A.Tup, A.Rec)) else A.Rec(tuple((x, A.Var(f"_k{i}")) for i, (x, _) in enumerate(key.items))))

    def put(e: A.Node) -> A.Node:
        if e in spots:
            return A.Var(spots[e])
        return A.rebuild(e, put)

    final = lambda e: A.substitute(put(e), bound | key_value)
    if q.group.having:
        grouped = grouped.where(column(final(q.group.having), out_env))
    return _finish(grouped, A.Select(final(q.head), q.binds, None, None, tuple((final(k), d) for k, d in q.order), q.limit, q.distinct), out_env)


def _project(p: A.Node, e: A.Node) -> dict[str, A.Node]:
    if isinstance(p, A.PVar):
        return {p.name: e}
    if isinstance(p, A.PTuple):
        return {k: v for i, q in enumerate(p.items) for k, v in _project(q, A.Field(e, f"_{i + 1}")).items()}
    if isinstance(p, A.PRec):
        return {k: v for name, q in p.items for k, v in _project(q, A.Field(e, name)).items()}
    return {}


def _flat_use(u) -> bool:
    b = u.element.body
    return isinstance(b, A.BagLit) and len(b.items) == 1 or isinstance(b, A.If) and isinstance(b.yes, A.BagLit) and len(b.yes.items) == 1


def _group_aggregate(u, v: str, env: dict[str, Column]) -> Column:
    b = u.element.body
    own = env | {u.element.params[0]: env[v]}
    if isinstance(b, A.If):
        test, x = F.coalesce(column(b.test, own), F.lit(False)), column(b.yes.items[0], own)
        if u.name == "count":
            return F.count_if(test)
        if u.name in ("all", "some"):
            return _declared(u.name, F.when(test, x).otherwise(F.lit(u.name == "all")))
        return _declared(u.name, F.when(test, x))
    return _declared(u.name, column(b.items[0], own))
