"""Rules over event-time streams: windows, sessions, late and repeated rows, joins, alerts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import tableau as T
from ..model import Rule
from ..operators.exact import pairs


def source(spark: SparkSession, path: str, schema=None, ts: str = "ts", files_per_batch: int | None = None) -> DataFrame:
    """Parquet files as a stream; a zone-less time column is cast, as watermarks need instants."""
    schema = schema or spark.read.parquet(path).schema
    reader = spark.readStream.schema(schema)
    if files_per_batch:
        reader = reader.option("maxFilesPerTrigger", files_per_batch)
    # a pattern instead of a plain path: a stream over a single file has no base folder otherwise
    out = reader.parquet(path[:-1] + f"[{path[-1]}]")
    return out.withColumn(ts, F.col(ts).cast("timestamp"))


def confidence_by_window(df: DataFrame, rule: Rule, ts: str = "ts", size: str = "1 day", slide: str | None = None, delay: str = "0 seconds") -> DataFrame:
    """start, scope_rows, keepers of every closed window; batch and stream alike.

    Three chained aggregations, (window, x, y), (window, x) and (window); each
    keeps state only until the watermark passes the window.
    """
    rows = pairs(df.withWatermark(ts, delay), rule, F.col(ts))
    rows = rows.filter(T.scope(rule, lambda n: F.col("x")[n]))
    ok = F.lit(True) if rule.assertion_free else T.admissible(rule, T.packed(rule))
    w = F.window(ts, size, slide) if slide else F.window(ts, size)
    a = rows.groupBy(w.alias("w"), "x", "y").agg(F.count("*").alias("n"))
    a = a.withColumn("good", F.when(ok, F.col("n")))
    b = a.groupBy("w", "x").agg(F.sum("n").alias("n_x"), F.coalesce(F.max("good"), F.lit(0)).alias("kept"))
    c = b.groupBy("w").agg(F.sum("n_x").alias("scope_rows"), F.sum("kept").alias("keepers"))
    return c.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "scope_rows", "keepers")


def sessions(df: DataFrame, key: str, y: str, ts: str = "ts", gap: str = "30 minutes", delay: str = "0 seconds") -> DataFrame:
    """key, start, n, holds of every closed session: does it have a single consequent?"""
    s = df.withWatermark(ts, delay).groupBy(F.session_window(ts, gap).alias("w"), key)
    out = s.agg(F.count("*").alias("n"), (F.min(y).eqNullSafe(F.max(y))).alias("holds"))
    return out.select(key, F.col("w.start").cast("timestamp_ntz").alias("start"), "n", "holds")


def without_repeats(df: DataFrame, id_cols: list[str], ts: str = "ts", delay: str = "1 hour") -> DataFrame:
    """Rows delivered again within the watermark's delay are dropped."""
    return df.withWatermark(ts, delay).dropDuplicatesWithinWatermark(id_cols)


def with_tableau(df: DataFrame, tableau: DataFrame, on: str) -> DataFrame:
    """Stream rows that a static table of constants lists, with its columns."""
    return df.join(tableau, on)


def agreement(a: DataFrame, b: DataFrame, key: str, within: str = "1 hour", ts: str = "ts", delay: str = "2 hours") -> DataFrame:
    """Pairs of rows from two feeds with equal key at most ``within`` apart."""
    left = a.withWatermark(ts, delay).select(F.col(key).alias("key_a"), F.col(ts).alias("ts_a"), F.col("event_id").alias("id_a"))
    right = b.withWatermark(ts, delay).select(F.col(key).alias("key_b"), F.col(ts).alias("ts_b"), F.col("event_id").alias("id_b"))
    near = (F.col("ts_b") >= F.col("ts_a")) & (F.col("ts_b") <= F.col("ts_a") + F.expr(f"interval {within}"))
    return left.join(right, (F.col("key_a") == F.col("key_b")) & near)


def run(df: DataFrame, path: str, checkpoint: str, mode: str = "append"):
    """Everything there is now, to Parquet; restarts go on from the checkpoint."""
    q = df.writeStream.outputMode(mode).format("parquet").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def late_rows(query) -> int:
    """Rows that came after their watermark and were dropped."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for op in p["stateOperators"])


def alerts(df: DataFrame, path: str, checkpoint: str, threshold: float = 0.05):
    """Appends closed windows to ``path``/line and those that moved by more than ``threshold`` against the window before to ``path``/alerts.

    Of the history a batch reads only the latest window before its own.
    """
    from ..operators.audit import shift

    def each(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        batch.select(F.col("start").alias("bucket"), "scope_rows", "keepers").write.mode("overwrite").parquet(f"{path}/line/batch={batch_id}")  # a repeated batch replaces itself
        line = spark.read.parquet(f"{path}/line/batch={batch_id}")
        before = spark.read.schema(line.schema).parquet(f"{path}/last/batch={batch_id - 1}") if batch_id else line.limit(0)
        both = before.withColumn("old", F.lit(True)).union(line.withColumn("old", F.lit(False)))
        moved = shift(both.withColumn("confidence", F.try_divide("keepers", "scope_rows")).withColumn("support", F.lit(1.0)), threshold=threshold)
        moved.filter("alert and not old").drop("old").write.mode("overwrite").parquet(f"{path}/alerts/batch={batch_id}")
        both.orderBy(F.desc("bucket")).limit(1).drop("old").write.mode("overwrite").parquet(f"{path}/last/batch={batch_id}")

    q = df.writeStream.outputMode("append").foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return q
