"""Registered queries run at the smallest scale; those with SQL equal it."""

import os

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
CORE = [n for n in entry.queries() if not n.startswith(("op1", "op2_", "op3_", "op4_", "op5_", "op6_", "op7_", "op8_", "op9_", "pipeline"))]
SLOW = ("w11_funnel_500", "s7_", "c7_survival_hash", "c9_", "p3_", "p4_")  # variants of others, or slow even here
SOME = [n for n in entry.oracle_sql() if n in CORE and not n.startswith(SLOW)]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{SF}/{f}'")
    return con


def rows_of(columns, rows):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    fix = lambda x: round(x, 5) if isinstance(x, float) else x
    return sorted(columns), sorted(str([fix(r[i]) for i in order]) for r in rows)


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, duck, name):
    df = entry.queries()[name](spark, SF)
    rel = duck.sql(entry.oracle_sql()[name])
    assert rows_of(df.columns, [tuple(r) for r in df.collect()]) == rows_of(rel.columns, rel.fetchall())


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries()) and len(CORE) > 100
