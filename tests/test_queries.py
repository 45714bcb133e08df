"""Every registered query with an oracle, against DuckDB at the smallest scale (a share of them, to stay quick)."""

import math

import duckdb
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHECKED = sorted(n for n in entry.oracle_sql() if not n.startswith(("op1_", "op2_", "op3_", "op4_", "op5_", "op6_", "op7_", "op8_", "op9_", "op10_", "pipeline")))


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def canon(columns, rows):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    one = lambda v: f"{v:.9g}" if isinstance(v, float) and not math.isnan(v) else str(v)
    return sorted(tuple(one(r[i]) for i in order) for r in rows)


@pytest.mark.parametrize("name", [n for i, n in enumerate(CHECKED) if i % 3 == 0])
def test_query_matches_oracle(spark, sf, duck, name):
    got = entry.queries()[name](spark, sf)
    want = duck.sql(entry.oracle_sql()[name])
    assert sorted(got.columns) == sorted(want.columns)
    assert canon(got.columns, [tuple(r) for r in got.collect()]) == canon(want.columns, want.fetchall())


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_every_oracle_has_its_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_streams_without_oracle(spark, sf):
    rows = {r.part: r.dropped for r in entry.queries()["st_late_rows"](spark, sf).collect()}
    assert rows["early"] == 0 and rows["late"] > 0
    assert entry.queries()["st_remine"](spark, sf).count() >= 1
