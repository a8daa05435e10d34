"""Cost and accuracy of estimates."""

from __future__ import annotations

import math
import time

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def abs_error(estimates: DataFrame, truth: DataFrame) -> DataFrame:
    """Rows of ``estimates`` with ``truth`` and ``error``, matched by rule_id."""
    t = truth.select("rule_id", F.col("confidence").alias("truth"))
    return estimates.join(F.broadcast(t), "rule_id").withColumn("error", F.abs(F.coalesce("confidence", F.lit(0.0)) - F.col("truth")))


def moments(runs: DataFrame, by=("method",)) -> DataFrame:
    """Over seeds: runs, mean error, bias, variance."""
    diff = F.col("confidence") - F.col("truth")
    return runs.groupBy(*by).agg(F.count("*").alias("runs"), F.avg("error").alias("mean_error"), F.avg(diff).alias("bias"), F.var_samp("confidence").alias("variance"))


def coverage(runs: DataFrame, eps: float, by=("method",)) -> DataFrame:
    """Share of runs whose error exceeds eps."""
    return runs.groupBy(*by).agg(F.count("*").alias("runs"), F.avg((F.col("error") > eps).cast("double")).alias("failures"))


def ratio(runs: DataFrame, base: str, by=("method",)) -> DataFrame:
    """Mean errors over that of method ``base``."""
    mean = runs.groupBy(*by).agg(F.avg("error").alias("mean_error"))
    ref = mean.filter(F.col("method") == base).agg(F.first("mean_error").alias("ref"))
    return mean.crossJoin(ref).withColumn("factor", F.try_divide("mean_error", "ref"))  # one row each method by one


def timed(fn):
    """Result of ``fn()`` and its seconds."""
    began = time.perf_counter()
    out = fn()
    return out, time.perf_counter() - began


def rows_per_second(n: int, seconds: float) -> float:
    return n / seconds if seconds > 0 else float("inf")


def fit_to_budget(method: str, budget: int, x_bytes: int = 24, y_bytes: int = 24, z: int = 20, delta: float = 0.1, n_levels: int = 14) -> dict:
    """Parameters with which a method's summary takes about ``budget`` bytes."""
    if method in ("two_scan", "suffix"):
        return {"t": max(1, budget // (x_bytes + 8 + z * (y_bytes + 8))), "z": z}
    if method == "group_sample":
        return {"t": max(1, budget // (x_bytes + z * (y_bytes + 8))), "z": z}
    if method == "row_sample":
        return {"m": max(1, budget // (x_bytes + y_bytes))}
    if method == "levels":
        # per level two sketches of 8 bytes a cell, and up to 4 / eps**3 keys; eps is what the width stands for
        depth = max(1, math.ceil(math.log(1 / delta)))
        width = max(2, int(budget / n_levels / (2 * depth * 8 + 2 / math.e * (x_bytes + y_bytes + 8))))
        return {"eps": min(0.7, (2 * math.e / width) ** (1 / 3)), "shape": (depth, width)}
    raise ValueError(method)


def support_sweep(df: DataFrame, rules, estimate) -> DataFrame:
    """error by support: ``estimate(df, rule)`` against exact for each rule."""
    from ..operators.exact import exact

    out = None
    for rule in rules:
        one = abs_error(estimate(df, rule), exact(df, rule).select("rule_id", "confidence"))
        truth = exact(df, rule).select("rule_id", F.col("support").alias("true_support"))
        one = one.join(F.broadcast(truth), "rule_id")
        out = one if out is None else out.unionByName(one)
    return out


def as_result(c: Column) -> Column:
    return F.round(c, 6)
