"""Queries whose results once differed from their SQL, or that once read no table."""

import datetime
import math

import duckdb
import pytest

from rulegauge import queries as library


def test_moving_range_rounds_seconds(spark, tmp_path):
    day = datetime.datetime(2024, 1, 1)
    at = lambda s: day + datetime.timedelta(seconds=s)
    rows = [(1, at(0.4), 1), (2, at(604800.6), 1), (3, at(0.5), 2), (4, at(604800.5), 2), (5, at(1.5), 3), (6, at(604801.5), 3)]
    spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long").write.parquet(str(tmp_path / "events.parquet"))
    c = duckdb.connect()
    c.sql(f"create view events as select * from '{tmp_path}/events.parquet/*.parquet'")
    want = sorted(c.sql(library.SQL["op_moving_range"]).fetchall())
    assert want[:2] == [(1, 1), (2, 1)]
    assert sorted(map(tuple, library.QUERIES["op_moving_range"](spark, str(tmp_path)).collect())) == want


def test_suffix_without_a_sampled_row_in_scope(spark, tmp_path):
    rows = [(k, 1000 + k % 5, "1-URGENT") for k in range(50)]
    spark.createDataFrame(rows, "o_orderkey long, o_custkey long, o_orderpriority string").write.parquet(str(tmp_path / "orders.parquet"))
    c = duckdb.connect()
    c.sql(f"create view orders as select * from '{tmp_path}/orders.parquet/*.parquet'")
    got = [tuple(r) for r in library.QUERIES["suffix_counts_variable"](spark, str(tmp_path)).collect()]
    assert got == c.sql(library.SQL["suffix_counts_variable"]).fetchall() == [(0, None)]


def plain(v):
    return round(v, 6) if isinstance(v, float) and math.isfinite(v) else v


#: Queries that once read no table.
READ = ["measure_bounds", "op_cte", "op_plan_checks", "synth_disjoint", "synth_hamming", *(f"synth_family{k}_z{z}" for k in (1, 2) for z in ("04", "08", "18"))]


@pytest.mark.parametrize("name", READ)
def test_reads_a_given_table(spark, sf, name):
    c = duckdb.connect()
    for t in ("part", "supplier", "nation", "orders", "lineitem"):
        c.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    df = library.QUERIES[name](spark, sf)
    assert df.inputFiles()
    want = c.sql(library.SQL[name])
    assert df.columns == want.columns
    assert sorted(tuple(map(plain, r)) for r in df.collect()) == sorted(tuple(map(plain, r)) for r in want.fetchall())
