"""Count-Min sketches as relations, which add up cell by cell."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import fast, portable


def shape(eps: float, delta: float) -> tuple[int, int]:
    """Depth and width for an error of eps * total with probability 1 - delta."""
    return max(1, math.ceil(math.log(1 / delta))), max(2, math.ceil(math.e / eps))


def bucket_columns(key: list[Column], depth: int, width: int, seed, kind: str = "fast") -> list[Column]:
    """The bucket of a key in each line of a sketch."""
    make = portable if kind == "portable" else fast
    return [F.pmod(make(f"{seed}/{d}", *key), F.lit(width)).cast("int") for d in range(depth)]


def buckets(key: list[Column], depth: int, width: int, seed, kind: str = "fast") -> Column:
    """Array of (depth, bucket) of a key."""
    return F.array(*[F.struct(F.lit(d).alias("depth"), b.alias("bucket")) for d, b in enumerate(bucket_columns(key, depth, width, seed, kind))])


def build(rows: DataFrame, key: list[Column], depth: int, width: int, seed, kind: str = "fast", group=(), weight: Column | None = None) -> DataFrame:
    """``group`` columns, depth, bucket, cnt; tasks add up their cells before the shuffle."""
    each = rows.select(*group, F.explode(buckets(key, depth, width, seed, kind)).alias("b"), (weight if weight is not None else F.lit(1)).alias("w"))
    return each.groupBy(*group, "b.depth", "b.bucket").agg(F.sum("w").cast("bigint").alias("cnt"))


def merge(*cells: DataFrame) -> DataFrame:
    out = cells[0]
    for c in cells[1:]:
        out = out.unionByName(c)
    return out.groupBy(*[c for c in out.columns if c != "cnt"]).agg(F.sum("cnt").alias("cnt"))


def estimate(cells: DataFrame, keys: DataFrame, key: list[Column], depth: int, width: int, seed, kind: str = "fast", group=()) -> DataFrame:
    """``keys`` with ``est``, the least of their cells (0 where a cell is missing)."""
    names = keys.columns
    each = keys.withColumn("__row", F.xxhash64(*[F.col(c) for c in names])).select("*", F.explode(buckets(key, depth, width, seed, kind)).alias("__b"))
    each = each.withColumns({"depth": F.col("__b.depth"), "bucket": F.col("__b.bucket")})
    on = [*group, "depth", "bucket"]
    hit = each.join(cells, on, "left")
    return hit.groupBy(*names).agg(F.min(F.coalesce("cnt", F.lit(0))).alias("est"))


def binary(df: DataFrame, column: str, eps: float, confidence: float, seed: int = 1, where: Column | None = None) -> DataFrame:
    """One row with the built-in sketch of a column's 64-bit hashes."""
    held = F.xxhash64(column)
    if where is not None:
        df = df.filter(where)
    return df.agg(F.count_min_sketch(held, F.lit(eps), F.lit(confidence), F.lit(seed)).alias("sketch"))


def read_binary(data: bytes) -> tuple[int, int, int, np.ndarray, np.ndarray]:
    """total, depth, width, hash multipliers and table of a built-in sketch."""
    head = np.frombuffer(data, ">i4", 1)[0]
    if head != 1:
        raise ValueError("unknown sketch version")
    total = int(np.frombuffer(data, ">i8", 1, 4)[0])
    depth, width = (int(v) for v in np.frombuffer(data, ">i4", 2, 12))
    mult = np.frombuffer(data, ">i8", depth, 20)
    table = np.frombuffer(data, ">i8", depth * width, 20 + 8 * depth).reshape(depth, width)
    return total, depth, width, mult, table
