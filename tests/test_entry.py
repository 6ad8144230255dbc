"""The driver's contract, and registered queries against DuckDB on the smallest tables."""

from __future__ import annotations

import math

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
CORE = [n for n in entry.queries() if not n.startswith("op") and n != "pipeline" and n in entry.oracle_sql()]


def test_entry_has_rows(spark):
    assert entry.entry(spark).count() > 0


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def same(x):
    return ("nan" if math.isnan(x) else f"{x:.9g}") if isinstance(x, float) else str(x)


@pytest.mark.parametrize("name", CORE)
def test_query_equals_its_sql(spark, duck, name):
    df, found = entry.queries()[name](spark, SF), duck.sql(entry.oracle_sql()[name])
    cols = sorted(df.columns)
    assert cols == sorted(found.columns)
    rows = sorted(tuple(same(v) for v in r) for r in df.select(*cols).collect())
    place = [found.columns.index(c) for c in cols]
    assert rows == sorted(tuple(same(r[i]) for i in place) for r in found.fetchall())
