"""No silent caps, scans that are counted, promises that are kept, and state across batches."""

from concurrent.futures import ThreadPoolExecutor

import pandas as pd
import pytest
from pyspark.sql import functions as F

from rulegauge.model import Pattern, Rule
from rulegauge.operators import audit, baselines, exact, levels, sampling, suffix, two_scan
from rulegauge.plans import inspect, store
from rulegauge.sources import synth
from rulegauge.sources.tables import read
from rulegauge.streaming import state, windows

XY = Rule(["x"], ["y"])


def test_null_constants_of_discovered_patterns(spark):
    rows = [(None, "a")] * 60 + [(k, f"b{k}") for k in range(20)] + [(k, f"c{k}") for k in range(20)]
    df = spark.createDataFrame(rows, "x int, y string")
    found = audit.discover(audit.cube(df, ["x"], ["y"]), ["x"], 0.9, 0.5, 100)
    assert [list(p) for p in found] == [["x"]]
    got = exact.exact(df, Rule(["x"], ["y"], found)).first()
    assert (got["scope_rows"], got["confidence"]) == (60, 1.0)


def test_positions_beyond_any_fixed_number_of_bits(spark):
    n = (1 << 21) + 1000
    row = spark.range(1).select(F.sequence(F.lit(0), F.lit(2 * (n - 1)), F.lit(2)).alias("positions"))
    got = row.select(*[suffix.interval(F.col("positions"), F.lit(v), n).alias(f"p{v}") for v in (-1, 0, 1, 4_195_001, 2 * (n - 1))]).first()
    assert list(got) == [0, 1, 1, 2_097_501, n]


def test_hot_groups_send_few_rows(spark):
    df = spark.range(200_000).select("id", F.lit(1).alias("x"), F.when(F.col("id") % 10 < 7, 0).otherwise(F.col("id")).alias("y"))
    got = suffix.suffix(df, XY, ["id"], ["id"], t=500, z=20).first()
    assert got["sampled"] == 500 and got["confidence"] == pytest.approx(0.7, abs=0.06)
    rows = exact.pairs(df, XY, F.col("id").alias("prio"), F.struct("id").alias("ord"))
    positions = rows.filter("prio % 400 = 0").groupBy("x").agg(F.array_sort(F.collect_set("ord")).alias("positions"))
    later = suffix.intervals(rows, positions, 1, 500).select("prio", "later").filter("prio in (0, 399, 400, 199999)").collect()
    assert sorted(tuple(r) for r in later) == [(0, 499), (399, 499), (400, 498), (199999, 0)]


def test_keys_of_hashed_joins_are_compared(spark):
    rows = spark.createDataFrame([(None, 1), (1, None), (1, 1), (2, 2)], "a int, b int").select(F.struct("a", "b").alias("x"))
    keys = rows.filter("x.a is null or x.b is null").withColumn("w", F.lit(1))
    assert sorted(tuple(r["x"]) for r in sampling.with_keys(rows, keys, 2).collect() if r["x"]["a"]) == [(1, None)]
    assert sampling.with_keys(rows, keys, 2).count() == 2 == sampling.with_keys(rows, keys, 1 << 40).count()
    text = inspect.text(sampling.with_keys(rows, keys, 2))
    assert "BroadcastHashJoin [row_hash" in text and "coalesce(x" not in text


def test_no_candidate_is_dropped_in_silence(spark):
    df = spark.range(60_000).select(F.col("id").alias("x"), F.lit(0).alias("y"))
    held = levels.LevelSummary.build(df, ["x"], ["y"], eps=0.1, levels=3, candidates=3000)
    assert held.tuples.filter("level = -1").count() >= 3000
    with pytest.raises(ValueError):
        levels.LevelSummary.build(df, ["x"], ["y"], eps=0.1, levels=3, candidates=100_000_000)


def test_level_estimates_keep_their_promise(spark):
    df = store.keep(synth.syn(spark, 20_000, 0.8))
    truth = exact.exact(df, XY).first()["confidence"]
    with ThreadPoolExecutor(4) as pool:
        got = list(pool.map(lambda s: levels.levels(df, XY, 0.1, 0.1, seed=s, shift_seed=s, max_levels=15, repeats=5).first(), range(20)))
    far = [abs(r["confidence"] - truth) > 0.1 for r in got]
    assert sum(far) <= 2 and {r["method"] for r in got} == {"levels_sketch_fixed"}


def test_sketch_summaries_do_not_grow_with_the_relation(spark):
    most = 13 * (2 * 3 * 202 + 2 * 204)  # levels; cells of two sketches, keys of two deals of counters
    for n in (5_000, 80_000):
        held = levels.LevelSummary.build(synth.syn(spark, n, 0.4), ["x"], ["y"], eps=0.3, levels=12)
        assert held.tuples.count() + held.cells.count() <= most


def test_scans(spark, sf):
    rows, rule, ids = read(spark, sf, "lineitem"), Rule(["l_partkey"], ["l_returnflag"]), ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity"]
    part = Rule(rule.lhs, rule.rhs, [Pattern(l_partkey=list(range(1, 100)))])
    n = rows.count()
    count = lambda fn: inspect.scans_run(spark, lambda: fn().first())[1]
    assert count(lambda: two_scan.two_scan(rows, rule, ids, mode="variable", n=n)) == 2
    assert count(lambda: two_scan.two_scan(rows, part, ids)) == 3
    assert count(lambda: suffix.suffix(rows, rule, ids, ["l_shipdate"], mode="variable", n=n)) == 2
    assert count(lambda: suffix.suffix(rows, part, ids, ["l_shipdate"])) == 3
    assert count(lambda: baselines.group_sample(rows, part, ids, 100)) == 3
    assert count(lambda: exact.exact(rows, rule)) == 1
    assert count(lambda: levels.levels(rows, rule, 0.3, max_levels=10)) == 2


def test_generated_rows_are_as_many_as_asked_for(spark):
    for z in (0.2, 0.8, 1.8):
        assert synth.syn(spark, 20_000, z).count() == 20_000
    assert {"type", "name", "country", "price", "tax", "itemid"} < set(synth.as_retail(synth.syn(spark, 100, 0.8)).columns)


def test_shared_folder_of_a_cluster(monkeypatch):
    class Context:
        master = "spark://host:7077"

        class _jsc:
            @staticmethod
            def sc():
                return type("S", (), {"getCheckpointDir": lambda self: type("O", (), {"isDefined": lambda self: False})()})()

    session = type("Session", (), {"conf": type("C", (), {"get": lambda self, k, d=None: None})(), "sparkContext": Context()})()
    with pytest.raises(ValueError):
        store.shared_dir(session)


def test_rows_of_a_batch_are_ordered_by_value_across_its_pieces():
    class Held:
        def __init__(self):
            self.value = None

        def exists(self):
            return self.value is not None

        def get(self):
            return self.value

        def update(self, v):
            self.value = v

    shard = state._Shard(100, 100, 1)
    shard.held = Held()
    # in order 2, 9, 10: a, b, b; by text 10, 2, 9: b, a, b; piece by piece 10, 2, 9 as well
    pieces = [pd.DataFrame({"x": ["g"], "y": ["b"], "ok": [True], "ord": [10]}), pd.DataFrame({"x": ["g", "g"], "y": ["b", "a"], "ok": [True, True], "ord": [9, 2]})]
    out = list(shard.handleInputRows((0,), iter(pieces), None))[0]
    # suffix winners: a of (a, b, b) no, b of (b, b) yes, b of (b) yes
    assert (out["n"][0], out["s"][0]) == (3, 2)
    import pickle

    assert [s[1] for s in pickle.loads(shard.held.value[0])["samples"]] == ["a", "b", "b"]


@pytest.fixture(scope="module")
def daily(spark, sf, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("events") / "e.parquet")
    rows = read(spark, sf, "events")
    for lo, hi in ((1, 10), (11, 20), (21, 31)):
        rows.filter(F.day("ts").between(lo, hi)).coalesce(1).write.mode("append").parquet(path)
    return path


def test_alerts_over_several_batches(spark, sf, daily):
    rule, out = Rule(["user_id"], ["event_type"]), store.shared_dir(spark)
    schema = spark.read.parquet(daily).schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(daily).withColumn("ts", F.col("ts").cast("timestamp"))
    windows.alerts(windows.confidence_by_window(stream, rule), out, store.shared_dir(spark), 0.02)
    line = spark.read.parquet(f"{out}/line").drop("batch")
    want = audit.shift(line.withColumn("confidence", F.try_divide("keepers", "scope_rows")).withColumn("support", F.lit(1.0)), threshold=0.02).filter("alert")
    got = spark.read.parquet(f"{out}/alerts")
    assert line.count() > 20 and sorted(r["bucket"] for r in got.collect()) == sorted(r["bucket"] for r in want.collect())


def test_sketch_cells_add_up_over_batches(spark, sf, daily):
    rule, out, how = Rule(["user_id"], ["event_type"]), store.shared_dir(spark), {"seed": 5, "kind": "portable"}
    schema = spark.read.parquet(daily).schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(daily)
    state.level_sink(stream, rule, out, store.shared_dir(spark), 0.3, levels=8, **how)
    whole = levels.LevelSummary.build(read(spark, sf, "events"), rule.lhs, rule.rhs, 0.3, levels=8, **how)
    held = state.level_summary(spark, out, rule, 0.3, **how)
    cols = ["level", "sketch", "depth", "bucket", "cnt"]
    assert held.cells.select(cols).exceptAll(whole.cells.select(cols)).isEmpty() and held.cells.count() == whole.cells.count() and held.n == whole.n
