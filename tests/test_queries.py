"""Every registered query with a SQL twin, against DuckDB on the smallest tables."""

import math
import os
import sys

import duckdb
import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

import __spark_entry__ as entry  # noqa: E402

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
HEAVY = {n for n in entry.queries() if n.startswith("overlap_brute")}


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


def normal(v):
    if v is None or (isinstance(v, float) and math.isnan(v)):
        return "null"
    return f"{v:.5f}" if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", sorted(set(entry.oracle_sql()) - HEAVY))
def test_query_equals_sql(spark, con, name):
    df = entry.queries()[name](spark, SF)
    names = sorted(df.columns)
    got = sorted(tuple(map(normal, r)) for r in df.select(*[f"`{c}`" for c in names]).collect())
    rel = con.execute(entry.oracle_sql()[name])
    at = {d[0]: i for i, d in enumerate(rel.description)}
    assert sorted(at) == names
    want = sorted(tuple(normal(r[at[c]]) for c in names) for r in rel.fetchall())
    assert got == want


def test_entry(spark):
    df = entry.entry(spark)
    assert df.columns == ["p_id", "q_id"] and df.count() == 228


def test_every_twin_has_its_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
