"""Queries against their SQL, plans, and streams against batches."""

import math

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from rulegauge import queries as library
from rulegauge.model import Rule
from rulegauge.operators import exact, two_scan
from rulegauge.plans import inspect
from rulegauge.plans.store import shared_dir
from rulegauge.sources.tables import TABLES, read
from rulegauge.sources.views import LINE_ID, retail, retail_rule
from rulegauge.streaming import windows


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return c


def plain(v):
    if isinstance(v, float):
        return round(v, 6) if math.isfinite(v) else str(v)
    return str(v)


#: One of each family; all are compared by the driver.
SOME = ["exact_retail_third", "exact_asserted", "exact_sort", "fd_violations", "verdicts", "two_scan_fixed_all", "two_scan_asserted", "suffix_indicator", "suffix_counts_fixed", "levels_fixed", "base_group_sample", "audit_timeline", "local_confidence", "synth_family2_z08", "op_join_asof", "op_rollup", "op_udtf_rule", "op_cells", "stream_tumbling"]


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, sf, duck, name):
    df = library.QUERIES[name](spark, sf)
    got = sorted(tuple(plain(r[c]) for c in sorted(df.columns)) for r in df.collect())
    rel = duck.sql(library.SQL[name])
    at = [rel.columns.index(c) for c in sorted(df.columns)]
    assert sorted(rel.columns) == sorted(df.columns)
    assert got == sorted(tuple(plain(r[i]) for i in at) for r in rel.fetchall())


def test_entry(spark):
    assert __spark_entry__.entry(spark).count() == 1
    assert set(library.SQL) <= set(library.QUERIES)
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_scope_reaches_the_scan(spark, sf):
    df = exact.in_scope(read(spark, sf, "part"), Rule(["p_type"], ["p_brand"], [{"p_type": "ECONOMY"}]))
    assert any("EqualTo(p_type,ECONOMY)" in f for f in inspect.pushed_filters(exact.pairs(df, Rule(["p_type"], ["p_brand"]))))
    assert "p_name" not in "".join(inspect.read_columns(exact.pairs(df, Rule(["p_type"], ["p_brand"]))))


def test_reservoirs_limit_before_the_exchange(spark, sf):
    from rulegauge.functions.hashing import Priority
    from rulegauge.operators.sampling import group_reservoirs

    rows = exact.pairs(read(spark, sf, "orders"), Rule(["o_custkey"], ["o_orderpriority"]), "o_orderkey")
    keys = rows.groupBy("x").agg(F.count("*").alias("w")).limit(50)
    family = Priority(["o_orderkey"])
    text = inspect.simple(group_reservoirs(rows, keys, 5, family(8), family, 50))
    assert "WindowGroupLimit" in text and "BroadcastHashJoin" in text


def test_estimate_close_to_exact(spark, sf):
    rows = retail(spark, sf)
    truth = exact.exact(rows, retail_rule("all")).first()["confidence"]
    for mode in ("fixed", "variable"):
        assert abs(two_scan.two_scan(rows, retail_rule("all"), LINE_ID, mode=mode).first()["confidence"] - truth) < 0.02


def test_stream_restart_and_late_rows(spark, sf, tmp_path):
    e = read(spark, sf, "events").orderBy("ts")
    days = e.withColumn("d", F.day("ts"))
    src, out, mark = str(tmp_path / "in"), shared_dir(spark), shared_dir(spark)
    rule = Rule(["user_id"], ["event_type"])

    def feed(where):
        days.filter(where).drop("d").coalesce(1).write.mode("append").parquet(src)

    def run():
        return windows.run(windows.confidence_by_window(windows.source(spark, src, e.schema), rule), out, mark)

    feed("d <= 10")
    run()
    feed("d between 11 and 20")
    run()
    feed("d = 2")  # older than the watermark
    q = run()
    assert windows.late_rows(q) > 0
    got = {r["start"].day: (r["scope_rows"], r["keepers"]) for r in spark.read.parquet(out).collect()}
    want = {r["bucket"]: (r["scope_rows"], r["keepers"]) for r in __import__("rulegauge.operators.audit", fromlist=["x"]).timeline(days.filter("d <= 19"), rule, F.col("d")).collect()}
    assert got == want
