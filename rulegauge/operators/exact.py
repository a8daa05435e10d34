"""Exact support and confidence.

A group is the rows that share one antecedent value; it keeps the most frequent
consequent that every applicable pattern admits.  All forms aggregate on (x, y)
first, which combines inside tasks and is safe for hot groups, and then on x.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import tableau as T
from ..model import Rule
from ..plans.store import keep
from . import sampling

RESULT = ("rule_id", "method", "n", "scope_rows", "support", "keepers", "confidence", "kept_share", "sampled", "groups", "space_bytes", "flags")


def pairs(df: DataFrame, rule: Rule, *more) -> DataFrame:
    """x and y as structs, plus ``more`` columns: what every method reads of the relation."""
    rule.validate(df.schema)
    x = F.struct(*[F.expr(a.rsplit(" AS ", 1)[0] if n != a else f"`{a}`").alias(n) for a, n in zip(rule.lhs, rule.x)])
    y = F.struct(*[F.expr(a.rsplit(" AS ", 1)[0] if n != a else f"`{a}`").alias(n) for a, n in zip(rule.rhs, rule.y)])
    return df.select(x.alias("x"), y.alias("y"), *more)


def in_scope(df: DataFrame, rule: Rule) -> DataFrame:
    """Rows of ``df`` that the rule applies to; the filter reaches the scan."""
    plain = {n: a for a, n in zip(rule.lhs, rule.x)}
    return df.filter(T.scope(rule, lambda n: F.col(n) if plain.get(n, n) == n else F.expr(plain[n].rsplit(" AS ", 1)[0]), raw=True))


def result(rule: Rule | Column, method: str, row: DataFrame, n: Column, scope: Column, keepers: Column, confidence: Column | None = None, sampled=None, groups=None, space=None, flags=()) -> DataFrame:
    """Rows in the common layout, one for each of ``row``; ``rule`` gives their name."""
    lit = lambda v, t: (v if isinstance(v, Column) else F.lit(v)).cast(t)
    confidence = confidence if confidence is not None else F.try_divide(keepers.cast("double"), scope.cast("double"))
    return row.select(
        (rule if isinstance(rule, Column) else F.lit(rule.name)).alias("rule_id"), F.lit(method).alias("method"), lit(n, "bigint").alias("n"), lit(scope, "double").alias("scope_rows"),
        F.coalesce(F.try_divide(scope.cast("double"), n.cast("double")), F.lit(0.0)).alias("support"), lit(keepers, "double").alias("keepers"), confidence.cast("double").alias("confidence"),
        F.try_divide(keepers.cast("double"), n.cast("double")).alias("kept_share"), lit(sampled, "bigint").alias("sampled"), lit(groups, "bigint").alias("groups"), lit(space, "bigint").alias("space_bytes"),
        (flags if isinstance(flags, Column) else F.array(*[F.lit(f) for f in flags]).cast("array<string>")).alias("flags"),
    )


def tuple_counts(df: DataFrame, rule: Rule) -> DataFrame:
    """x, y, n, ok: rows of each (x, y) in scope, and whether y is admissible."""
    counted = pairs(in_scope(df, rule), rule).groupBy("x", "y").agg(F.count("*").alias("n"))
    return counted.withColumn("ok", F.lit(True) if rule.assertion_free else T.admissible(rule, T.packed(rule)))


def from_tuples(counted: DataFrame) -> DataFrame:
    out = counted.groupBy("x").agg(F.sum("n").alias("n_x"), F.coalesce(F.max(F.when(F.col("ok"), F.col("n"))), F.lit(0)).alias("kept"))
    return out.withColumn("conf_x", F.col("kept") / F.col("n_x"))


def group_stats(df: DataFrame, rule: Rule) -> DataFrame:
    """x, n_x, kept, conf_x of every group in scope."""
    return from_tuples(tuple_counts(df, rule))


def group_stats_sorted(df: DataFrame, rule: Rule) -> DataFrame:
    """The same by sorting on (x, y): run lengths of y within x."""
    rows = pairs(in_scope(df, rule), rule)
    ok = F.lit(True) if rule.assertion_free else T.admissible(rule, T.packed(rule))
    w = Window.partitionBy("x").orderBy("y")
    runs = rows.withColumn("run", F.row_number().over(w) - F.rank().over(w) + 1).withColumn("ok", ok)
    out = runs.groupBy("x").agg(F.count("*").alias("n_x"), F.coalesce(F.max(F.when(F.col("ok"), F.col("run"))), F.lit(0)).cast("bigint").alias("kept"))
    return out.withColumn("conf_x", F.col("kept") / F.col("n_x"))


def join_groups(rows: DataFrame, groups: DataFrame, keep_all: bool = False) -> DataFrame:
    """``rows`` (x, more) with the columns of ``groups`` (x, n_x, more; one row a group).

    Groups of more than a millionth of all rows, of which there can be no more
    than a million, are broadcast; their rows are never shuffled, and no other
    group is large enough to fill a task.  ``keep_all`` keeps rows without a group.
    """
    groups = keep(groups)
    n = groups.agg(F.coalesce(F.sum("n_x"), F.lit(0))).first()[0]
    hot = F.col("n_x") * sampling.BROADCAST_KEYS > n
    more = [c for c in groups.columns if c != "x"]
    first = rows.alias("r").join(F.broadcast(groups.filter(hot)).alias("g"), F.col("r.x").eqNullSafe(F.col("g.x")), "left").select("r.*", *[F.col(f"g.{c}").alias(f"hot_{c}") for c in more])
    found = first.filter("hot_n_x is not null").select(*rows.columns, *[F.col(f"hot_{c}").alias(c) for c in more])
    rest = first.filter("hot_n_x is null").select(*rows.columns).alias("r")
    slow = rest.join(groups.filter(~hot).alias("g"), F.col("r.x").eqNullSafe(F.col("g.x")), "left" if keep_all else "inner").select("r.*", *[F.col(f"g.{c}").alias(c) for c in more])
    return found.unionByName(slow)


def group_stats_mode(df: DataFrame, rule: Rule) -> DataFrame:
    """The same with the built-in mode, for rules without assertions."""
    if not rule.assertion_free:
        raise ValueError("mode cannot tell admissible consequents apart")
    rows = pairs(in_scope(df, rule), rule)
    # mode skips nulls, a struct is never null
    top = rows.groupBy("x").agg(F.mode("y").alias("top"), F.count("*").alias("n_x"))
    out = join_groups(rows, top).groupBy("x", "n_x").agg(F.count_if(F.col("y").eqNullSafe(F.col("top"))).alias("kept"))
    return out.select("x", "n_x", "kept", (F.col("kept") / F.col("n_x")).alias("conf_x"))


def exact(df: DataFrame, rule: Rule, strategy: str = "hash") -> DataFrame:
    """One result row; strategy: hash, sort or mode."""
    stats = {"hash": group_stats, "sort": group_stats_sorted, "mode": group_stats_mode}[strategy](df, rule)
    total = stats.agg(F.coalesce(F.sum("n_x"), F.lit(0)).alias("scope"), F.coalesce(F.sum("kept"), F.lit(0)).alias("kept"), F.count("*").alias("groups"))
    # without conditions the scope is the relation, and nothing else is to be counted
    row = total.withColumn("n_all", F.col("scope")) if rule.unconditional else total.crossJoin(df.agg(F.count("*").alias("n_all")))  # two single rows
    return result(rule, f"exact_{strategy}", row, F.col("n_all"), F.col("scope"), F.col("kept"), sampled=F.col("scope"), groups=F.col("groups"))


def sizes(df: DataFrame, rule: Rule | None = None) -> tuple[int, int]:
    """Rows of ``df`` and of the rule's scope, both from one scan.

    Not taken by an observation inside the sampling scan: a stage that runs again
    after a lost executor would be counted twice.
    """
    if rule is None or rule.unconditional:
        n = df.count()
        return n, n
    row = support(df, rule).first()
    return row["n"], row["scope_rows"]


def support(df: DataFrame, rule: Rule) -> DataFrame:
    """n, scope_rows, support in one scan."""
    names = {n: a for a, n in zip(rule.lhs, rule.x)}
    hit = T.scope(rule, lambda n: F.col(n) if names.get(n, n) == n else F.expr(names[n].rsplit(" AS ", 1)[0]))
    out = df.agg(F.count("*").alias("n"), F.count_if(hit).alias("scope_rows"))
    return out.withColumn("support", F.coalesce(F.try_divide("scope_rows", "n"), F.lit(0.0)))


def fd_violations(df: DataFrame, lhs: list[str], rhs: list[str]) -> DataFrame:
    """x, n_y of groups with more than one consequent; empty if the dependency holds."""
    rows = pairs(df, Rule.fd(lhs, rhs))
    return rows.groupBy("x").agg(F.count_distinct("y").alias("n_y")).filter("n_y > 1")


def fd_holds(df: DataFrame, lhs: list[str], rhs: list[str]) -> bool:
    """Stops at the first violating group."""
    return fd_violations(df, lhs, rhs).limit(1).isEmpty()


def rule_holds(df: DataFrame, rule: Rule) -> DataFrame:
    """holds, bad_groups (several consequents), bad_rows (inadmissible)."""
    counted = tuple_counts(df, rule)
    per = counted.groupBy("x").agg(F.count("*").alias("n_y"), F.sum(F.when(F.col("ok"), 0).otherwise(F.col("n"))).alias("bad"))
    out = per.agg(F.count_if(F.col("n_y") > 1).alias("bad_groups"), F.coalesce(F.sum("bad"), F.lit(0)).alias("bad_rows"))
    return out.withColumn("holds", (F.col("bad_groups") == 0) & (F.col("bad_rows") == 0))


def verdicts(df: DataFrame, rule: Rule) -> DataFrame:
    """Rows of ``df`` in scope with ``kept``; of equally frequent winners the least y stays.

    Winners are found per group by aggregation and joined back, those of hot
    groups by a broadcast, so no group is gathered in one task.
    """
    counted = tuple_counts(df, rule).filter("ok")
    best = counted.groupBy("x").agg(F.sum("n").alias("n_x"), F.min(F.struct((-F.col("n")).alias("m"), F.col("y").alias("y")))["y"].alias("winner"))
    rows = pairs(in_scope(df, rule), rule, F.struct(*[F.col(c) for c in df.columns]).alias("row"))
    kept = F.col("winner").isNotNull() & F.col("y").eqNullSafe(F.col("winner"))
    return join_groups(rows, best, keep_all=True).select("row.*", kept.alias("kept"))
