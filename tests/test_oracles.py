"""Every query that SQL can state, against DuckDB on the smallest tables."""

import math
import os
from collections import Counter

import duckdb
import pytest

import __spark_entry__ as entry
from viewgap.plans import registry

SF = os.environ.get("ORACLE_SF_DIR", "/root/testdata/sf0.001")
SQL = registry.oracle_sql()


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 5) + 0.0
    return str(v) if hasattr(v, "isoformat") else v


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for name in os.listdir(SF):
        con.sql(f"CREATE VIEW {name.removesuffix('.parquet')} AS SELECT * FROM '{SF}/{name}'")
    return con


@pytest.mark.parametrize("name", SQL)
def test_query_matches_sql(spark, duck, name):
    got = registry.queries()[name](spark, SF)
    want = duck.sql(SQL[name])
    columns = sorted(want.columns)
    assert sorted(got.columns) == columns
    places = [want.columns.index(c) for c in columns]
    a = Counter(tuple(plain(r[c]) for c in columns) for r in got.collect())
    b = Counter(tuple(plain(r[i]) for i in places) for r in want.fetchall())
    assert a == b, (list((a - b).items())[:3], list((b - a).items())[:3])


def test_entry_and_names(spark):
    queries = entry.queries()
    assert set(entry.oracle_sql()) <= set(queries) and len(queries) > 150
    assert entry.entry(spark).limit(1).count() == 1
