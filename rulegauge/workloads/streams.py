"""Streaming queries, run over what there is, beside their batch meaning as SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..model import Rule
from ..operators import countmin
from ..operators.suffix import suffix_one_pass  # noqa: F401  (the batch twin)
from ..plans.store import shared_dir
from ..streaming import state, windows
from .methods import H

Q: dict = {}
S: dict[str, str] = {}
BY_USER = Rule(["user_id"], ["event_type"], name="by_user")


def add(name: str, sql: str | None = None):
    def put(fn):
        Q[name] = fn
        if sql:
            S[name] = sql
        return fn

    return put


def _events(spark, sf):
    return windows.source(spark, f"{sf}/events.parquet")


def _sink(spark, df, mode="append"):
    out, mark = shared_dir(spark), shared_dir(spark)
    windows.run(df, out, mark, mode)
    return spark.read.schema(df.schema).parquet(out)


def _window_sql(slices: str, size: int) -> str:
    return f"""
with w as (select *, {slices} as start from events), t as (select start, user_id, event_type, count(*) as n from w group by all), g as (select start, user_id, sum(n) as n_x, max(n) as kept from t group by all)
select start, sum(n_x)::bigint as scope_rows, sum(kept)::bigint as keepers from g group by start having start + interval {size} day <= (select max(ts) from events)"""


@add("stream_tumbling", _window_sql("date_trunc('day', ts)::timestamp", 1))
def _(spark, sf):
    return _sink(spark, windows.confidence_by_window(_events(spark, sf), BY_USER))


@add("stream_sliding", _window_sql("unnest([date_trunc('day', ts)::timestamp, date_trunc('day', ts)::timestamp - interval 1 day])", 2))
def _(spark, sf):
    return _sink(spark, windows.confidence_by_window(_events(spark, sf), BY_USER, size="2 days", slide="1 day"))


@add("stream_sessions", """
with a as (select *, case when ts - lag(ts) over w < interval 6 hour then 0 else 1 end as new from events window w as (partition by user_id order by ts)),
b as (select *, sum(new) over (partition by user_id order by ts, event_id rows unbounded preceding) as s from a)
select user_id, min(ts) as start, count(*) as n, min(event_type) = max(event_type) as holds from b group by user_id, s having max(ts) + interval 6 hour <= (select max(ts) from events)""")
def _(spark, sf):
    return _sink(spark, windows.sessions(_events(spark, sf), "user_id", "event_type", gap="6 hours"))


@add("stream_without_repeats", "select event_id, user_id from events")
def _(spark, sf):
    e = _events(spark, sf)
    twice = e.union(e).select("event_id", "user_id", "ts")
    return _sink(spark, windows.without_repeats(twice, ["event_id"], delay="40 days").select("event_id", "user_id"))


@add("stream_static_tableau", "select event_type, count(*) as n from events where event_type in ('click', 'view') group by 1")
def _(spark, sf):
    tableau = spark.createDataFrame([("click", 0), ("view", 1)], "event_type string, pattern_id int")
    return _sink(spark, windows.with_tableau(_events(spark, sf), tableau, "event_type").select("event_id", "event_type")).groupBy("event_type").agg(F.count("*").alias("n"))


@add("stream_stream_join", "select a.event_id as id_a, b.event_id as id_b from events a join events b on a.user_id = b.user_id and b.ts between a.ts and a.ts + interval 1 hour where a.event_type = 'click' and b.event_type = 'view'")
def _(spark, sf):
    e = _events(spark, sf)
    a, b = e.filter("event_type = 'click'"), _events(spark, sf).filter("event_type = 'view'")
    return _sink(spark, windows.agreement(a, b, "user_id").select("id_a", "id_b"))


@add("stream_alerts", f"with line as ({_window_sql("date_trunc('day', ts)::timestamp", 1)}), d as (select *, abs(keepers / scope_rows - lag(keepers / scope_rows) over (order by start)) as d from line) select start as bucket, scope_rows, keepers from d where d > 0.02")
def _(spark, sf):
    out = shared_dir(spark)
    windows.alerts(windows.confidence_by_window(_events(spark, sf), BY_USER), out, shared_dir(spark), 0.02)
    return spark.read.parquet(f"{out}/alerts").select("bucket", "scope_rows", "keepers")


_SINK = {"seed": 5, "kind": "portable"}


@add("stream_level_sink", " union all ".join(f"select 'x' as sketch, {d} as depth, ({H(f'x5/{d}', '-1', 'user_id')} % {countmin.shape(0.2**3 / 2, 0.1)[1]})::int as bucket, count(*) as cnt from events group by all" for d in range(3)))
def _(spark, sf):
    """Cells of the groups of level -1 after all batches."""
    out = shared_dir(spark)
    state.level_sink(_events(spark, sf), BY_USER, out, shared_dir(spark), 0.2, **_SINK)
    return state.level_summary(spark, out, BY_USER, 0.2, **_SINK).cells.filter("level = -1 and sketch = 'x'").select("sketch", "depth", "bucket", "cnt")


@add("stream_suffix_state", "with t as (select user_id, event_type, count(*) as n from events group by all), g as (select sum(n) as n_x, max(n) as kept from t group by user_id) select sum(n_x)::bigint as scope_rows, round(sum(kept) / sum(n_x), 6) as confidence from g")
def _(spark, sf):
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key, None)
    spark.conf.set(key, state.ROCKSDB)
    try:
        rows: list = []
        # samples and reservoirs that hold everything give the exact confidence, whatever the order of arrival
        df = state.suffix_state(_events(spark, sf), BY_USER, "ts", t=10_000_000, z=10_000)
        out, mark = shared_dir(spark), shared_dir(spark)
        q = df.writeStream.outputMode("update").foreachBatch(lambda b, i: b.write.mode("overwrite").parquet(f"{out}/batch={i}")).option("checkpointLocation", mark).trigger(availableNow=True).start()
        q.awaitTermination()
        del rows
    finally:
        spark.conf.set(key, before) if before else spark.conf.unset(key)
    return state.last_of_shards(spark.read.schema("shard long, n long, t long, s long").parquet(out)).withColumn("confidence", F.round("confidence", 6))
