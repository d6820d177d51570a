"""Cases of the reviews' findings on the core queries."""

import pytest
from pyspark.sql import functions as F

from nestbag.lang.parser import parse
from nestbag.operators import physical as P
from nestbag.plans.derive import run_query
from nestbag.plans.interp import evaluate

from test_language import bag, collected


def rows(df):
    return sorted(map(repr, (tuple(r) for r in df.collect())))


def test_a_joined_right_side_is_measured_before_it_is_refused(spark):
    keyed = spark.range(60_000).select(F.col("id").alias("s"), (F.col("id") % 1000).alias("j"))
    names = spark.range(1000).select(F.col("id").alias("n"), F.concat(F.lit("n"), "id").alias("name"))
    pairs = P.replicated_join(keyed, names, "j", "n", P.Reducer(product=True))
    assert P.estimated_bytes(pairs) > 1 << 30  # Catalyst multiplies both sides
    x = spark.range(0, 60_000, 7).select(F.col("id").alias("x"))
    got = P.replicated_join(x, pairs, "x", "s", P.Reducer(product=True))
    assert got.where(F.col("name") == F.concat(F.lit("n"), F.col("x") % 1000)).count() == x.count() == got.count()
    for small in (1 << 16, 600_000):  # by rows, and by bytes
        with pytest.raises(ValueError):
            P.replicated_join(x, pairs, "x", "s", P.Reducer(product=True), max_broadcast=small)
    assert not P.fits(pairs.withColumn("name", F.repeat("name", 50)), 10 << 20) and P.fits(pairs, 10 << 20)


POSTS = [
    {"site": "weir", "no": 7, "readings": [{"hour": 6, "mm": 12.0, "tags": [{"t": 1}, {"t": 3}]}, {"hour": 18, "mm": 3.5, "tags": []}, {"hour": 19, "mm": 3.5, "tags": [{"t": 2}]}]},
    {"site": "ford", "no": 4, "readings": []},
    {"site": "lock", "no": 4, "readings": [{"hour": 7, "mm": None, "tags": [{"t": 5}]}, {"hour": 8, "mm": 4.0, "tags": [{"t": 5}, {"t": 4}]}]},
    {"site": "pond", "no": None, "readings": [{"hour": 1, "mm": 1.0, "tags": []}, {"hour": 2, "mm": 2.0, "tags": [{"t": 1}]}]},
]
LIMITS = [{"no": 4, "low": 1.0}, {"no": 7, "low": 3.0}, {"no": 7, "low": 7.0}]
EARLY = {
    "above the mean": "from p in posts, r in p.readings where r.mm >= avg(from q in p.readings yield q.mm) yield {s: p.site, h: r.hour, n: count(from q in p.readings where q.mm > 2.0 yield q.hour)}",
    "used whole": "from p in posts, r in p.readings where r.mm > min(from q in p.readings yield q.mm) yield {p: p, r: r}",
    "two levels": "from p in posts, r in p.readings, t in r.tags where t.t < max(from u in r.tags yield u.t) or count(from q in p.readings yield q.hour) > 2 yield {s: p.site, t: t.t}",
    "joined": "from p in posts, r in p.readings, l in limits where l.no = p.no and r.mm >= l.low and r.mm < max(from q in p.readings yield q.mm) yield {s: p.site, h: r.hour}",
    "inside": "from l in limits yield {low: l.low, s: (from p in posts, r in p.readings where p.no = l.no and r.mm >= avg(from q in p.readings yield q.mm) yield r.hour), n: sum(from p in posts, r in p.readings where p.no = l.no and r.mm >= avg(from q in p.readings yield q.mm) yield r.hour)}",
    "linked": "from p in posts, r in p.readings yield {h: r.hour, n: count(from l in limits where l.low = min(from q in p.readings yield q.mm) yield l.no)}",
    "grouped": "from p in posts, r in p.readings where r.mm >= avg(from q in p.readings yield q.mm) group k by p.no yield {k: k, ps: p, n: count(r)}",
    "shadowed": "from p in posts, r in p.readings yield {h: r.hour, x: sum(from p in p.readings yield p.mm), y: (from p in p.readings where count(from q in p.tags yield q.t) > 0 yield p.hour)}",
}


@pytest.mark.parametrize("name", EARLY)
def test_aggregates_before_an_unnest_mean_what_the_interpreter_says(spark, name):
    kind = "site string, no long, readings array<struct<hour:long,mm:double,tags:array<struct<t:long>>>>"
    tables = {"posts": spark.createDataFrame(POSTS, kind), "limits": spark.createDataFrame(LIMITS, "no long, low double")}
    got, want = collected(run_query(EARLY[name], tables)), evaluate(parse(EARLY[name]), {"posts": POSTS, "limits": LIMITS})
    assert bag(got) == bag(want) and got


def test_an_aggregate_of_the_outer_row_is_not_folded_for_each_element(spark):
    df = run_query(EARLY["above the mean"], {"posts": spark.createDataFrame(POSTS, "site string, no long, readings array<struct<hour:long,mm:double>>")})
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    above, below = plan.split("Generate explode", 1)
    assert "aggregate(" not in above and "aggregate(" in below


def test_flat_tuples_do_not_multiply_independent_variables(spark, sf):
    import __spark_entry__ as entry

    plan = entry.queries()["b8_flat_then_regroup"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Relation [") == 5 and "s_suppkey" not in plan.replace("Relation [s_suppkey", "")


def test_band_joins_keep_pairs_whose_difference_is_rounded_to_the_band(spark):
    x = spark.createDataFrame([(1, -1e-20), (2, None), (3, 3.25), (4, float("nan"))], "a long, p double")
    y = spark.createDataFrame([(5, 0.5), (6, None), (None, 3.0), (None, 3.0), (8, 3.75), (9, 3.76), (10, float("nan"))], "b long, q double")
    want = x.crossJoin(y).where("abs(p - q) <= 0.5")
    assert rows(P.band_join(x, y, "p", "q", 0.5).select("a", "p", "b", "q")) == rows(want.select("a", "p", "b", "q")) and want.count() == 4


@pytest.mark.parametrize("options", [{}, {"max_broadcast": 0}, {"cell_rows": 2, "task_rows": 3}, {"max_broadcast": 0, "cell_rows": 2, "task_rows": 3}])
def test_pairs_that_fail_a_condition_are_not_formed(spark, options):
    x = spark.createDataFrame([(i, "ab"[i % 2] if i % 5 else None, i % 4) for i in range(24)], "x long, k string, n long")
    y = spark.createDataFrame([(i if i % 7 else None, "abc"[i % 3], i % 5 if i % 6 else None) for i in range(30)] + [(3, "a", 2)] * 3, "y long, j string, m long")
    want = x.crossJoin(y).where("k = j and n < m").select("x", "k", "n", "y", "j", "m")
    got = P.cell_join(x, y, "k", "j", F.col("n") < F.col("m"), ["m"], **options)
    assert rows(got.select(want.columns)) == rows(want) and want.count() > 40
