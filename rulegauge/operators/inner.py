"""Confidence of one group, and group confidences from samples."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import tableau as T
from ..functions.hashing import Priority
from ..model import Rule
from .exact import in_scope, pairs
from .spacesaving import frequent


def winners(counted: DataFrame, rule: Rule, *group) -> DataFrame:
    """Per group of ``counted`` (x, y, n, more): n_seen and top, the most frequent admissible consequent's count or 0."""
    ok = F.lit(True) if rule.assertion_free else T.admissible(rule, T.packed(rule))
    return counted.groupBy("x", *group).agg(F.sum("n").alias("n_seen"), F.coalesce(F.max(F.when(ok, F.col("n"))), F.lit(0)).alias("top"))


def one_group(df: DataFrame, rule: Rule, x: dict) -> DataFrame:
    rows = df
    for name, value in x.items():
        rows = rows.filter(F.col(name).eqNullSafe(F.lit(value)))
    return in_scope(rows, rule)


def group_conf(df: DataFrame, rule: Rule, x: dict, how: str = "exact", size: int = 100, seed=8, family: Priority | None = None) -> DataFrame:
    """n_seen, top, conf_x of the group with antecedent ``x``.

    how: exact; reservoir (of ``size`` rows); heavy (``size`` bounded counters,
    off by less than 1 / size).
    """
    rows = one_group(df, rule, x)
    if how == "reservoir":
        family = family or Priority([c for c in df.columns])
        rows = rows.withColumn("prio", family(seed)).orderBy("prio", *family.id_cols).limit(size)
    if how == "heavy":
        found = frequent(pairs(rows, rule), size)
        ok = T.admissible(rule, T.packed(rule))
        out = found.groupBy("x").agg(F.max("n_x").alias("n_seen"), F.coalesce(F.max(F.when(ok, F.col("n") - F.col("error"))), F.lit(0)).alias("top"))
    else:
        out = winners(pairs(rows, rule).groupBy("x", "y").agg(F.count("*").alias("n")), rule)
    return out.select("n_seen", "top", (F.col("top") / F.col("n_seen")).alias("conf_x"))


def compare_inner(df: DataFrame, rule: Rule, x: dict, size: int = 100, **how) -> DataFrame:
    """One row per form: how, n_seen, conf_x, error against the exact value."""
    forms = [group_conf(df, rule, x, h, size, **how).select(F.lit(h).alias("how"), "n_seen", "conf_x") for h in ("exact", "reservoir", "heavy")]
    out = forms[0].union(forms[1]).union(forms[2])
    truth = forms[0].select(F.col("conf_x").alias("truth"))
    return out.crossJoin(truth).withColumn("error", F.abs(F.col("conf_x") - F.col("truth")))  # three rows by one


def bytes_of(struct: str, df: DataFrame) -> Column:
    """Stored size of a packed struct: the bytes of its fields as text."""
    names = [f.name for f in df.schema[struct].dataType.fields]
    total = F.lit(0)
    for n in names:
        total = total + F.coalesce(F.octet_length(F.col(struct)[n].cast("string")), F.lit(1))
    return total
