"""Bottom-k samples by hash priority: of rows, of groups, and inside groups."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import Priority

#: Most sampled keys that are broadcast; more are joined by a shuffle.
BROADCAST_KEYS = 1_000_000


def enough(k: int, n: int) -> float:
    """Share of priorities below which k of n rows lie, but for a chance under 1e-12."""
    return min(1.0, (k + 8 * math.sqrt(k) + 60) / max(n, 1))


def bottom_k(df: DataFrame, k: int, prio: Column, family: Priority, n: int | None = None, ties=()) -> DataFrame:
    """The k rows of least priority, with ``prio``.

    With the row count ``n`` known, a threshold on the priority first leaves
    about k rows in all tasks together, so the merge does not grow with the
    number of tasks; without it each task sends k rows.
    """
    out = df.withColumn("prio", prio)
    if n is not None and (share := enough(k, n)) < 1:
        out = out.filter(family.below(F.col("prio"), share))
    return out.orderBy("prio", *ties).limit(k)


def with_replacement(sample: DataFrame, t: int, n: int, seed: int, family: Priority) -> DataFrame:
    """``sample`` (bottom t of n) with ``draws``: how often t draws with replacement hit each row.

    A draw hits a new row with probability (n - seen) / n and else one of those
    seen, all alike; new rows come in priority order.  Only counts are simulated.
    """
    import random

    rng, hits = random.Random(seed), []
    for _ in range(t):
        if rng.random() * n >= len(hits):
            hits.append(1)
        else:
            hits[rng.randrange(len(hits))] += 1
    counts = sample.sparkSession.createDataFrame(list(enumerate(hits, 1)), "place int, draws int")
    placed = sample.withColumn("place", F.row_number().over(Window.orderBy("prio", *family.id_cols)))  # at most t rows
    return placed.join(F.broadcast(counts), "place").drop("place")


def with_keys(rows: DataFrame, keys: DataFrame, n_keys: int) -> DataFrame:
    """``rows`` whose x is among ``keys`` (x and more columns), those columns added.

    The join is on a 64-bit hash of x, one long that needs no packing of x for the
    many rows that miss; those that hit are compared as they are, by an expression
    that the planner does not take for a second join key.
    """
    hashed = F.xxhash64(*[v for n in rows.schema["x"].dataType.names for v in (F.col("x")[n], F.col("x")[n].isNull())])
    k = keys.withColumn("key_hash", hashed).withColumnRenamed("x", "key_x")
    k = F.broadcast(k) if n_keys <= BROADCAST_KEYS else k
    hit = rows.withColumn("row_hash", hashed).join(k, (F.col("row_hash") == F.col("key_hash")) & F.array_contains(F.array("key_x"), F.col("x")))
    return hit.drop("key_x", "key_hash", "row_hash")


def group_reservoirs(rows: DataFrame, keys: DataFrame, z: int, prio: Column, family: Priority, n_keys: int, n: int | None = None, t: int | None = None, ties=()) -> DataFrame:
    """The z rows of least priority of every group among ``keys`` (x, w).

    Tasks keep z rows of a group each.  With n and t known, frequent keys (w of t
    sampled rows, so about w * n / t rows) also get a priority threshold, which
    bounds what all tasks send for a hot group together; below it the rows left
    are a uniform sample as well.
    """
    hit = with_keys(rows, keys, n_keys).withColumn("prio", prio)
    if n and t and n > t:
        size = F.col("w") * (n / t) / 2
        hit = hit.filter((F.col("w") < 64) | (F.col("prio") < F.least(F.lit(1.0), (z + 8 * math.sqrt(z) + 60) / size) * float(family.range)))
    w = Window.partitionBy("x").orderBy("prio", *ties)
    return hit.withColumn("place", F.row_number().over(w)).filter(F.col("place") <= z).drop("place")
