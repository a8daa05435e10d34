"""Rules over time, per pattern, and discovered from groups."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import tableau as T
from ..model import IsNull, Pattern, Rule
from .exact import group_stats, in_scope, pairs


def timeline(df: DataFrame, rule: Rule, bucket: Column) -> DataFrame:
    """bucket, n, scope_rows, support, keepers, confidence: the rule inside each batch of rows."""
    hit = T.scope(rule, lambda n: F.col("x")[n])
    ok = F.lit(True) if rule.assertion_free else T.admissible(rule, T.packed(rule))
    counted = pairs(df, rule, bucket.alias("bucket")).groupBy("bucket", "x", "y").agg(F.count("*").alias("n"))
    counted = counted.withColumn("hit", hit).withColumn("ok", ok)
    per = counted.groupBy("bucket", "x", "hit").agg(F.sum("n").alias("n"), F.coalesce(F.max(F.when(F.col("ok"), F.col("n"))), F.lit(0)).alias("kept"))
    out = per.groupBy("bucket").agg(F.sum("n").alias("n"), F.coalesce(F.sum(F.when(F.col("hit"), F.col("n"))), F.lit(0)).alias("scope_rows"), F.coalesce(F.sum(F.when(F.col("hit"), F.col("kept"))), F.lit(0)).alias("keepers"))
    return out.withColumns({"support": F.col("scope_rows") / F.col("n"), "confidence": F.try_divide("keepers", "scope_rows")})


def shift(line: DataFrame, lag: int = 1, threshold: float = 0.05) -> DataFrame:
    """``timeline`` rows with changes against ``lag`` batches before, and ``alert``."""
    w = Window.orderBy("bucket")  # one row a batch
    d = lambda c: F.abs(F.col(c) - F.lag(c, lag).over(w))
    out = line.withColumn("d_confidence", d("confidence")).withColumn("d_support", d("support"))
    return out.withColumn("alert", F.coalesce(F.greatest("d_confidence", "d_support") > threshold, F.lit(False)))


def backfill(summaries: dict, rule: Rule) -> DataFrame:
    """batch, confidence, support of a new tableau over stored summaries of older batches, the one without a date last."""
    out = None
    for batch in sorted(summaries, key=lambda b: (b is None, b)):
        one = summaries[batch].estimate(rule).select(F.lit(batch).alias("batch"), "n", "support", "confidence")
        out = one if out is None else out.union(one)
    return out


def first_significant(line: DataFrame, by: str, min_support: float, min_confidence: float) -> DataFrame:
    """The first batch at which the rule had both."""
    hit = line.filter((F.col("support") >= min_support) & (F.col("confidence") >= min_confidence))
    return hit.agg(F.min(by).alias(by), F.min_by("confidence", by).alias("confidence"), F.min_by("support", by).alias("support"))


def local_confidence(df: DataFrame, rule: Rule) -> DataFrame:
    """pattern_id, scope_rows, keepers, confidence of each pattern's own rows.

    Groups are evaluated once, under all patterns, and then dealt to the
    patterns they match.
    """
    stats = group_stats(df, rule)
    each = stats.select(F.explode(T.pattern_columns(rule, lambda n: F.col("x")[n])).alias("pattern_id"), "n_x", "kept")
    out = each.groupBy("pattern_id").agg(F.sum("n_x").alias("scope_rows"), F.sum("kept").alias("keepers"))
    return out.withColumn("confidence", F.col("keepers") / F.col("scope_rows"))


def fail_patterns(df: DataFrame, rule: Rule, max_confidence: float) -> DataFrame:
    """Patterns whose rows mostly break the rule."""
    return local_confidence(df, rule).filter(F.col("confidence") <= max_confidence)


def fail_confidence(df: DataFrame, rule: Rule) -> DataFrame:
    """pattern_id with the share of its rows that must go."""
    return local_confidence(df, rule).withColumn("fail_confidence", 1 - F.col("confidence"))


def cube(df: DataFrame, lhs: list[str], rhs: list[str]) -> DataFrame:
    """lhs columns (null: wildcard, told by ``gid``), scope_rows, keepers, confidence of every assertion-free pattern."""
    stats = group_stats(df, Rule.fd(lhs, rhs)).select("x.*", "n_x", "kept")
    out = stats.cube(*lhs).agg(F.grouping_id().alias("gid"), F.sum("n_x").alias("scope_rows"), F.sum("kept").alias("keepers"))
    return out.withColumn("confidence", F.col("keepers") / F.col("scope_rows"))


def cube_of_summary(summary) -> DataFrame:
    """The same cube estimated from a two-scan summary: rows scaled from sampled hits."""
    from .inner import winners

    rule = Rule.fd(summary.lhs, summary.rhs)
    tops = winners(summary.watched.groupBy("x", "y").agg(F.sum("n").alias("n")), rule)
    per = summary.keys.alias("k").join(tops.alias("c"), F.col("k.x").eqNullSafe(F.col("c.x"))).select("k.x.*", "w", (F.col("top") / F.col("n_seen")).alias("c"))
    scale = summary.n / max(summary.t, 1)
    out = per.cube(*rule.x).agg(F.grouping_id().alias("gid"), (F.sum("w") * scale).alias("scope_rows"), (F.sum(F.col("w") * F.col("c")) * scale).alias("keepers"))
    return out.withColumn("confidence", F.col("keepers") / F.col("scope_rows"))


def discover(cells: DataFrame, lhs: list[str], min_confidence: float, min_support: float, n: int, most: int = 10_000, least: float = 0.01) -> list[Pattern]:
    """Patterns that cover at least ``min_support`` of the rows, chosen greedily among cube cells that are confident.

    Only cells with at least ``least`` of the wanted rows compete, which bounds
    their number by 2**|X| / (least * min_support); ``most`` is checked against
    it and never silently applied.  A null constant becomes the cell IsNull.
    """
    good = cells.filter((F.col("confidence") >= min_confidence) & (F.col("scope_rows") >= least * min_support * n))
    rows = good.orderBy(F.desc("scope_rows"), *lhs).limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError("too many candidate cells: raise min_support")
    chosen: list[Pattern] = []
    covered = 0.0
    for r in rows:  # larger cells first; a cell inside a chosen one adds nothing
        wild = [bool(r["gid"] >> (len(lhs) - 1 - i) & 1) for i in range(len(lhs))]
        p = Pattern({a: IsNull() if r[a] is None else r[a] for a, w in zip(lhs, wild) if not w})
        if any(all(p.get(k) == v for k, v in q.items()) for q in chosen):
            continue
        apart = all(any(k in p and p[k] != v for k, v in q.items()) for q in chosen)
        if not apart:
            continue
        chosen.append(p)
        covered += r["scope_rows"]
        if covered >= min_support * n:
            break
    return chosen
