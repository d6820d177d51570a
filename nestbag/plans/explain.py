"""Every stage of a query's compilation as text."""

from __future__ import annotations

from pyspark.sql import DataFrame

from nestbag.lang import ast as A
from nestbag.lang.parser import parse, show
from nestbag.metrics import plan_stats, q_error
from nestbag.plans.derive import Plan, compile_query
from nestbag.plans.graph import header, pattern_trees
from nestbag.plans.simplify import simplify


def explain(text: str, tables: dict[str, DataFrame], **options) -> str:
    """Tree, simplified form with the rules that fired, pattern trees, header, moves, bags and plan measures."""
    tree = parse(text)
    trace: list[str] = []
    simple = simplify(tree, ("R2", "R3", "R5"), trace)
    out = [f"query      {show(tree)}", f"simplified {show(simple)}  [{' '.join(trace) or 'no rule'}]"]
    if isinstance(simple, A.Select):
        out += [f"tree       {t}" for t in pattern_trees(simple)]
        out.append(f"header     {show(header(simple, set(tables)))}")
    plan = Plan()
    df = compile_query(tree, tables, plan=plan, **options)
    out.append(f"rules      {' '.join(plan.rules) or 'none'}")
    out += [f"move       {m}" for m in plan.moves] + [f"attached   {a}" for a in plan.attached]
    out += [f"observed   {m}: {e:.0f} rows estimated, {o:.0f} found (q-error {q_error(e, o):.1f})" for m, e, o in plan.observed]
    s = plan_stats(df)
    out.append(f"plan       {s.exchanges} exchanges, {s.broadcasts} broadcasts, {s.scans} scans, {s.python_nodes} Python nodes")
    return "\n".join(out)
