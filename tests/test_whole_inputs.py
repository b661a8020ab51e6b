"""The whole-table queries: their inputs grow with the tables, and their lineage is that of their SQL."""

import inspect
import os

import duckdb
import pytest
from pyspark.sql import functions as F

from rowtrace.workloads.registry import QUERIES, SQL

CUT = ["pairing_flag_status_sums", "anti_join_trace", "anti_join_trace_all", "union_trace", "intersect_trace", "except_trace", "union_all_trace", "intersect_all_trace", "except_all_trace", "full_outer_trace"]


@pytest.mark.parametrize("name", CUT)
def test_every_cut_input_has_a_whole_one(spark, smoke, name):
    whole = f"{name}_whole"
    assert " % " not in inspect.getsource(QUERIES[whole]) + SQL[whole] and "LIMIT" not in SQL[whole]
    con = duckdb.connect()
    for f in os.listdir(smoke):
        con.execute(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{smoke}/{f}'")
    df = QUERIES[whole](spark, smoke)
    want = con.execute(f"SELECT {', '.join(df.columns)} FROM ({SQL[whole]})").fetchall()
    assert sorted(map(tuple, df.collect())) == sorted(want)


def counted(spark, name, folder, **tables):
    """A query over tables given as SELECTs of DuckDB, and its SQL over the same."""
    con = duckdb.connect()
    for t, sql in tables.items():
        con.execute(f"COPY ({sql}) TO '{folder}/{t}.parquet' (FORMAT parquet)")
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    df = QUERIES[name](spark, str(folder))
    assert sorted(map(tuple, df.collect())) == sorted(con.execute(f"SELECT {', '.join(df.columns)} FROM ({SQL[name]})").fetchall())
    return df


def test_the_normalised_plan_runs_over_the_tables(spark, smoke, tmp_path):
    tables = {t: f"SELECT * FROM '{smoke}/{t}.parquet'" for t in ("orders", "part")} | {"lineitem": f"SELECT l.* FROM '{smoke}/lineitem.parquet' l, range(2)"}
    once = {r.segment: r for r in QUERIES["normalization_plan_table"](spark, smoke).collect()}
    twice = {r.segment: r for r in counted(spark, "normalization_plan_table", tmp_path, **tables).select("segment", "rows_in", "rows_out").collect()}
    assert once[1].rows_in > 0 and twice[1].rows_in == 2 * once[1].rows_in and twice[1].rows_out == once[1].rows_out == once[2].rows_in


def test_the_example_steps_run_over_the_tables(spark, smoke, tmp_path):
    tables = {t: f"SELECT * FROM '{smoke}/{t}.parquet'" for t in ("orders", "part")} | {"lineitem": f"SELECT l.* FROM '{smoke}/lineitem.parquet' l, range(2)", "customer": f"SELECT * REPLACE (-1.0 AS c_acctbal) FROM '{smoke}/customer.parquet'"}
    once = {r.step: r for r in QUERIES["trait_table"](spark, smoke).collect()}
    other = {r.step: r for r in counted(spark, "trait_table", tmp_path, **tables).collect()}
    assert once["T1"].rows_out > once["T1"].rows_in > 0 and other["T1"].rows_out == 2 * once["T1"].rows_out
    assert once["T9"].rows_out > 0 and (other["T8"].rows_in, other["T8"].rows_out, other["T9"].rows_out) == (once["T8"].rows_in, 0, 0)


def test_long_sequences_run_over_all_events(spark, smoke, tmp_path):
    events = spark.read.parquet(f"{smoke}/events.parquet")
    twice = events.unionByName(events.withColumns({"event_id": F.col("event_id") + 1_000_000, "user_id": F.col("user_id") + 1_000_000}))
    twice.write.parquet(str(tmp_path / "events.parquet"))
    once = {r.n: r for r in QUERIES["long_sequences"](spark, smoke).collect()}
    more = {r.n: r for r in QUERIES["long_sequences"](spark, str(tmp_path)).collect()}
    assert once.keys() == more.keys() == {5, 10, 20, 40, 60} and all(r.same for r in (*once.values(), *more.values()))
    assert once[5].rows_out == events.count() and all(more[n].rows_out == 2 * once[n].rows_out > 0 for n in once)
