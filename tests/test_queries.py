"""Every query with SQL returns what DuckDB returns on the same files."""

import math
import os

import duckdb
import pytest

import __spark_entry__ as entry
from tubeanon.queries import FIXTURE_SQL, FIXTURES, ORACLE_SQL, QUERIES

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Too few objects at the smallest size for a window of ten days to have sets.
LARGER = {"stream_periodic_release"}


def plain(v):
    if isinstance(v, bool) or v is None or isinstance(v, str):
        return str(v)
    if isinstance(v, float):
        return "nan" if math.isnan(v) else repr(round(v, 6) + 0.0)
    return str(v)


@pytest.fixture(scope="module")
def duck():
    def connect(sf):
        con = duckdb.connect()
        for t in TABLES:
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
        return con

    return connect


@pytest.mark.parametrize("name", [*sorted(ORACLE_SQL), *sorted(FIXTURE_SQL)])
def test_against_sql(spark, sf, duck, name):
    sf = sf.replace("0.001", "0.01") if name in LARGER else sf
    df = (QUERIES | FIXTURES)[name](spark, sf)
    cur = duck(sf).execute((ORACLE_SQL | FIXTURE_SQL)[name])
    columns = [c[0] for c in cur.description]
    assert sorted(columns) == sorted(df.columns)
    want = sorted(tuple(plain(r[columns.index(c)]) for c in df.columns) for r in cur.fetchall())
    assert sorted(tuple(map(plain, r)) for r in df.collect()) == want


def test_entry_has_rows(spark):
    assert entry.entry(spark).count() > 0


def test_registration():
    q, o = entry.queries(), entry.oracle_sql()
    assert not set(FIXTURES) & set(q)
    assert set(o) <= set(q) and set(QUERIES) <= set(q)
    if os.path.isdir(os.path.join(os.path.dirname(entry.__file__), "tubeanon", "llm")):
        assert "pipeline" in q and all(any(n.startswith(f"op{i}_") for n in q) for i in range(1, 11))
