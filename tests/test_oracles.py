"""Every registered lineage query against its SQL in DuckDB, on the smallest tables."""

import os

import duckdb
import pytest

from rowtrace.workloads.registry import QUERIES, SQL


@pytest.fixture(scope="module")
def duck(smoke):
    con = duckdb.connect()
    for f in os.listdir(smoke):
        con.execute(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{smoke}/{f}'")
    return con


def normal(rows, columns):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted([tuple(None if r[i] is None or r[i] != r[i] else str(r[i]) for i in order) for r in rows], key=str)


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, smoke, duck, name):
    df = QUERIES[name](spark, smoke)
    got = normal([tuple(r) for r in df.collect()], df.columns)
    if name in SQL:
        want = duck.execute(SQL[name])
        columns = [c[0] for c in want.description]
        assert sorted(columns) == sorted(df.columns)
        assert got == normal(want.fetchall(), columns)
    else:
        assert got


def test_flagship(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
