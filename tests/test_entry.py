"""Registered queries against their SQL on the given tables, and the entry points without the optional folders."""

import os
import shutil
import subprocess
import sys

import duckdb
import pytest

import __spark_entry__ as entry

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CORE = [n for n in entry.oracle_sql() if n[0] != "o" and n != "pipeline"]


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", CORE)
def test_query_equals_its_sql(spark, sf, con, tmp_path, name):
    df = entry.queries()[name](spark, sf)
    df.write.parquet(str(tmp_path / "out"))
    cols = ", ".join(f'"{c}"' for c in sorted(df.columns))
    con.execute(f"CREATE OR REPLACE TEMP TABLE want AS SELECT {cols} FROM ({entry.oracle_sql()[name]})")
    con.execute(f"CREATE OR REPLACE TEMP TABLE got AS SELECT {cols} FROM '{tmp_path}/out/*.parquet'")
    missing = con.execute("SELECT * FROM want EXCEPT ALL SELECT * FROM got LIMIT 3").fetchall()
    extra = con.execute("SELECT * FROM got EXCEPT ALL SELECT * FROM want LIMIT 3").fetchall()
    assert not missing and not extra


def test_entry_has_rows(spark):
    assert entry.entry(spark).count() == 3


def test_every_sql_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_the_rest_works_without_the_optional_folders(tmp_path):
    for p in ("nestbag", "__spark_entry__.py"):
        src, dst = os.path.join(ROOT, p), tmp_path / p
        shutil.copytree(src, dst, ignore=shutil.ignore_patterns("llm", "__pycache__")) if os.path.isdir(src) else shutil.copy(src, dst)
    said = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; q = e.queries(); assert 'w1_nested_average' in q and 'pipeline' not in q and not any(n.startswith('op') for n in q); e.oracle_sql(); print('fine')"], cwd=tmp_path, capture_output=True, text=True, env={**os.environ, "PYTHONPATH": str(tmp_path)})
    assert said.stdout.strip() == "fine", said.stderr[-500:]
