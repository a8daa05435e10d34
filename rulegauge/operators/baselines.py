"""The two sampling baselines, an ablation, and Spark's own samplers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import tableau as T
from ..functions.hashing import Priority
from ..model import Rule
from ..plans.store import keep
from . import sampling
from .exact import exact, from_tuples, in_scope, pairs, result, sizes
from .inner import bytes_of, winners


def row_sample(df: DataFrame, rule: Rule, id_cols, m: int, seed=7, kind="fast", mode="fixed") -> DataFrame:
    """Confidence inside a uniform sample of m rows."""
    family = Priority(id_cols, kind)
    n_all, n = sizes(df, rule if mode == "fixed" else None)
    rows = in_scope(df, rule) if mode == "fixed" else df
    ties = [f"id_{i}" for i in range(len(id_cols))]
    base = pairs(rows, rule, family(seed).alias("p"), *[F.col(c).alias(t) for c, t in zip(id_cols, ties)])
    sample = sampling.bottom_k(base, m, F.col("p"), family, n, ties)
    hit = sample.filter(T.scope(rule, lambda a: F.col("x")[a]))
    counted = hit.groupBy("x", "y").agg(F.count("*").alias("n"), F.sum(bytes_of("x", sample) + bytes_of("y", sample)).alias("b"))
    counted = counted.withColumn("ok", F.lit(True) if rule.assertion_free else T.admissible(rule, T.packed(rule)))
    space = counted.agg(F.coalesce(F.sum("b"), F.lit(0)).alias("space"))
    row = from_tuples(counted).agg(F.coalesce(F.sum("n_x"), F.lit(0)).alias("hits"), F.coalesce(F.sum("kept"), F.lit(0)).alias("kept"), F.count("*").alias("groups")).crossJoin(space)
    conf = F.try_divide(F.col("kept").cast("double"), F.col("hits").cast("double"))
    scope = F.lit(n) if mode == "fixed" else F.col("hits") / F.lit(float(max(1, min(m, n)))) * n
    return result(rule, f"row_sample_{mode}", row, F.lit(n_all), scope, F.coalesce(conf, F.lit(0.0)) * scope, conf, F.col("hits"), F.col("groups"), F.col("space"))


def group_sample(df: DataFrame, rule: Rule, id_cols, t: int, z: int | None = 20, weighted: bool = False, seeds=(9, 8), kind="fast", mode="fixed") -> DataFrame:
    """Mean confidence of t uniformly chosen groups, from z rows of each (None: all rows).

    ``weighted`` takes group sizes into account instead of the plain mean.
    """
    family = Priority(id_cols, kind)
    n_all, n_scope = sizes(df, rule if mode == "fixed" else None)
    rows = in_scope(df, rule) if mode == "fixed" else df
    ties = [f"id_{i}" for i in range(len(id_cols))]
    base = pairs(rows, rule, family(seeds[1]).alias("p2"), *[F.col(c).alias(k) for c, k in zip(id_cols, ties)])
    hashed = family(seeds[0], *[F.col("x")[a] for a in rule.x]).alias("p1")
    # scan 1 finds the groups with their sizes, which scan 2 then needs not count
    counted = base.groupBy("x").agg(F.count("*").alias("n_x"))
    groups = keep(counted.select("x", "n_x", hashed).orderBy("p1", *[F.col("x")[a] for a in rule.x]).limit(t).select("x", "n_x", F.lit(1).alias("w")))
    watched = sampling.group_reservoirs(base, groups.select("x", "w"), z, F.col("p2"), family, t, ties=ties) if z else sampling.with_keys(base, groups.select("x", "w"), t)
    tops = winners(watched.groupBy("x", "y").agg(F.count("*").alias("n")), rule)
    per = tops.alias("a").join(groups.alias("b"), F.col("a.x").eqNullSafe(F.col("b.x"))).select("a.x", "n_seen", "top", "n_x")
    per = per.filter(T.scope(rule, lambda a: F.col("x")[a])).withColumn("c", F.col("top") / F.col("n_seen"))
    mean = F.try_divide(F.sum(F.col("c") * F.col("n_x")), F.sum("n_x")) if weighted else F.avg("c")
    row = per.agg(mean.alias("conf"), F.coalesce(F.sum("n_seen"), F.lit(0)).alias("hits"), F.count("*").alias("groups"))
    scope = F.lit(float(n_scope)) if mode == "fixed" else F.lit(None).cast("double")
    name = "group_sample_weighted" if weighted else "group_sample"
    return result(rule, f"{name}_{mode}", row, F.lit(n_all), scope, F.col("conf") * scope, F.col("conf"), F.col("hits"), F.col("groups"), F.col("hits") * 16)


def builtin_sample(df: DataFrame, rule: Rule, fraction: float, seed: int = 1) -> DataFrame:
    """Row sample by Spark's own sampler (not the same in other engines)."""
    return exact(df.sample(fraction=fraction, seed=seed), rule).withColumn("method", F.lit("builtin_sample"))


def builtin_sample_by(df: DataFrame, rule: Rule, column: str, fractions: dict, seed: int = 1) -> DataFrame:
    return exact(df.sampleBy(column, fractions, seed), rule).withColumn("method", F.lit("builtin_sample_by"))


def builtin_tablesample(df: DataFrame, rule: Rule, percent: float) -> DataFrame:
    rows = df.sparkSession.sql(f"SELECT * FROM {{d}} TABLESAMPLE ({percent} PERCENT) REPEATABLE (1)", d=df)
    return exact(rows, rule).withColumn("method", F.lit("builtin_tablesample"))


def builtin_frequent_items(df: DataFrame, columns: list[str], support: float = 0.01) -> DataFrame:
    return df.stat.freqItems(columns, support)
