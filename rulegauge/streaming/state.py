"""Estimators with state: the one-pass suffix estimator, and level sketches added up batch by batch."""

from __future__ import annotations

import pickle
import zlib

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from ..model import Rule
from ..operators import countmin
from ..operators import levels as L
from ..operators.exact import in_scope, pairs
from ..operators.suffix import OnePass, _ok
from ..plans.store import keep

ROCKSDB = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


class _Shard(StatefulProcessor):
    """One shard's estimator, held as bytes between batches."""

    def __init__(self, t: int, z: int, seed: int):
        self.t, self.z, self.seed = t, z, seed

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.held = handle.getValueState("estimator", "data binary")

    def handleInputRows(self, key, rows, timerValues):
        if self.held.exists():
            made = pickle.loads(self.held.get()[0])
            one = OnePass(self.t, self.z, 0)
            one.__dict__.update(made)
        else:
            one = OnePass(self.t, self.z, zlib.crc32(f"{self.seed}/{key[0]}".encode()))
        # the parts of a batch are only pieces of what arrived: their rows are put in order together
        arrived = pd.concat(list(rows)).sort_values("ord", kind="stable")
        for x, y, ok in arrived[["x", "y", "ok"]].itertuples(index=False):
            one.add(x, y, bool(ok))
        self.held.update((pickle.dumps(one.__dict__),))
        yield pd.DataFrame({"shard": [int(key[0])], "n": [one.n], "t": [len(one.samples)], "s": [int(one.score())]})

    def close(self) -> None:
        pass


def suffix_state(df: DataFrame, rule: Rule, order_by: str, shards: int = 8, t: int = 2500, z: int = 20, seed: int = 7) -> DataFrame:
    """shard, n, t, s after every batch; a shard's groups are wholly its own.

    Rows arrive in batches; inside a batch they are taken in the order of
    ``order_by``, compared by its own type.

    Needs the RocksDB state store (``ROCKSDB`` as
    spark.sql.streaming.stateStore.providerClass, which a session may set).
    """
    js = {"ignoreNullFields": "false"}
    rows = pairs(in_scope(df, rule), rule, F.col(order_by).alias("ord")).withColumn("ok", _ok(rule))
    rows = rows.select(F.to_json("x", js).alias("x"), F.to_json("y", js).alias("y"), "ok", "ord").withColumn("shard", F.pmod(F.xxhash64("x"), F.lit(shards)).cast("int"))
    return rows.groupBy("shard").transformWithStateInPandas(_Shard(-(-t // shards), z, seed), "shard long, n long, t long, s long", "update", "none")


def last_of_shards(rows: DataFrame) -> DataFrame:
    """scope_rows, confidence from the latest state of every shard."""
    last = rows.groupBy("shard").agg(F.max_by(F.struct("n", "t", "s"), "n").alias("v")).select("v.*")
    return last.agg(F.sum("n").alias("scope_rows"), (F.sum(F.col("n") * F.col("s") / F.col("t")) / F.sum("n")).alias("confidence"))


def level_sink(df: DataFrame, rule: Rule, path: str, checkpoint: str, eps: float = 0.1, **how):
    """Adds each batch's sketch cells and frequent keys to ``path``; a batch that runs again replaces its own part.

    ``how`` goes to ``LevelSummary.build``.  What a batch adds does not grow with its rows.
    """

    def each(batch: DataFrame, batch_id: int) -> None:
        held = L.LevelSummary.build(batch, rule.lhs, rule.rhs, eps, **how)
        held.cells.write.mode("overwrite").parquet(f"{path}/cells/batch={batch_id}")
        held.tuples.write.mode("overwrite").parquet(f"{path}/keys/batch={batch_id}")

    q = df.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def level_summary(spark: SparkSession, path: str, rule: Rule, eps: float = 0.1, delta: float = 0.1, seed=5, kind: str = "fast", shape=None) -> L.LevelSummary:
    """The summary of all batches so far: cells add up, keys unite."""
    cells = keep(countmin.merge(spark.read.parquet(f"{path}/cells").drop("batch")))
    keys = keep(spark.read.parquet(f"{path}/keys").drop("batch").distinct())
    totals = keep(cells.filter("sketch = 'x' and depth = 0").groupBy("level").agg(F.sum("cnt").alias("rows")))
    n = totals.filter("level = -1").agg(F.coalesce(F.sum("rows"), F.lit(0))).first()[0]
    return L.LevelSummary(rule.lhs, rule.rhs, eps, L.MAX_LEVELS, keys, totals, cells, None, 0, n, (*(shape or countmin.shape(eps**3 / 2, delta)), seed, kind))
