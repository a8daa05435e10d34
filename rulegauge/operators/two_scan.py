"""Two-scan estimator: sample rows, then watch their groups.

Scan 1 takes a uniform sample of t rows; the groups of those rows, weighted by
how often they were hit, are a sample of groups in proportion to size.  Scan 2
collects what those groups' confidences need: a reservoir of z rows each, z
bounded counters each, or exact counts.  The estimate is the weighted mean.  With a fixed tableau both scans read the scope only;
with a variable one the summary describes the whole relation and any tableau
over the same antecedent is applied to it later.
"""

from __future__ import annotations

import time
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import tableau as T
from ..functions.hashing import Priority
from ..model import Rule
from ..plans.store import keep
from . import sampling
from .exact import in_scope, pairs, result, sizes
from .inner import bytes_of, winners
from .spacesaving import frequent

T_DEFAULT, Z_DEFAULT = 2500, 20


@dataclass
class TwoScanSummary:
    """keys: x, w; watched: x, y, n (rows of a reservoir count 1), rest; n rows were scanned, t sampled."""

    lhs: list[str]
    rhs: list[str]
    keys: DataFrame
    watched: DataFrame
    n: int
    t: int
    inner: str

    @classmethod
    def build(cls, df: DataFrame, lhs, rhs, id_cols, t=T_DEFAULT, z=Z_DEFAULT, inner="reservoir", seeds=(7, 8), kind="fast", keep_cols=(), replacement=False, n: int | None = None, times: dict | None = None) -> TwoScanSummary:
        """``times``, if given, gets the seconds of the sampling pass."""
        family, rule = Priority(id_cols, kind), Rule(list(lhs), list(rhs))
        n = df.count() if n is None else n
        began = time.perf_counter()
        rest = F.struct(*[F.col(c) for c in keep_cols]) if keep_cols else F.lit(0)
        rows = pairs(df, rule, family(seeds[0]).alias("p1"), family(seeds[1]).alias("p2"), *[F.col(c).alias(f"id_{i}") for i, c in enumerate(id_cols)], rest.alias("rest"))
        ties = [f"id_{i}" for i in range(len(id_cols))]
        sample = sampling.bottom_k(rows.select("x", "p1", *ties), t, F.col("p1"), family, n, ties)
        if replacement:
            sample = sampling.with_replacement(sample, t, n, seeds[0], Priority(ties, kind))
        weight = F.sum("draws") if replacement else F.count("*")
        keys = keep(sample.groupBy("x").agg(weight.cast("bigint").alias("w")))
        if times is not None:
            times["sample"] = time.perf_counter() - began
        n_keys, t_now = keys.agg(F.count("*"), F.coalesce(F.sum("w"), F.lit(0))).first()
        if inner == "reservoir":
            watched = sampling.group_reservoirs(rows, keys, z, F.col("p2"), family, n_keys, n, t, ties).select("x", "y", F.lit(1).cast("bigint").alias("n"), "rest")
        elif inner == "exact":
            watched = sampling.with_keys(rows, keys, n_keys).groupBy("x", "y").agg(F.count("*").alias("n")).withColumn("rest", F.lit(0))
        elif inner == "heavy":
            found = frequent(sampling.with_keys(rows.select("x", "y"), keys, n_keys), z)
            # what counters may have counted too much goes to no consequent
            watched = found.select("x", "y", (F.col("n") - F.col("error")).alias("n"), F.col("n_x").alias("rest"))
        else:
            raise ValueError(inner)
        return cls(list(lhs), list(rhs), keys, keep(watched), n, t_now, inner)

    def save(self, path: str) -> None:
        spark = self.keys.sparkSession
        self.keys.write.mode("overwrite").parquet(f"{path}/keys")
        self.watched.write.mode("overwrite").parquet(f"{path}/watched")
        meta = [(str(self.n), str(self.t), self.inner, self.lhs, self.rhs)]
        spark.createDataFrame(meta, "n string, t string, inner string, lhs array<string>, rhs array<string>").coalesce(1).write.mode("overwrite").json(f"{path}/meta")

    @classmethod
    def load(cls, spark, path: str) -> TwoScanSummary:
        m = spark.read.json(f"{path}/meta").first()
        return cls(list(m["lhs"]), list(m["rhs"]), spark.read.parquet(f"{path}/keys"), spark.read.parquet(f"{path}/watched"), int(m["n"]), int(m["t"]), m["inner"])

    def matching(self, rule: Rule) -> DataFrame:
        """Sampled groups in the rule's scope."""
        if rule.lhs != self.lhs:
            raise ValueError("the summary was built for another antecedent")
        return self.keys.filter(T.scope(rule, lambda n: F.col("x")[n]))

    def t_matching(self, rule: Rule) -> int:
        return self.matching(rule).agg(F.coalesce(F.sum("w"), F.lit(0))).first()[0]

    def late(self, rule: Rule) -> DataFrame:
        """Watched rows with the rule's consequent, which may differ from the summary's if whole rows were kept."""
        if rule.rhs == self.rhs:
            return self.watched
        if self.inner != "reservoir":
            raise ValueError("only reservoirs of rows can change the consequent")
        y = F.struct(*[F.col("rest")[n].alias(n) for n in rule.y])
        return self.watched.withColumn("y", y)

    def estimate(self, rule: Rule, fixed: bool = False, method: str | None = None, flags=()) -> DataFrame:
        """One result row; ``fixed``: all scanned rows were in the rule's scope, n of the result is theirs."""
        keys = self.matching(rule)
        watched = self.late(rule)
        counted = watched.groupBy("x", "y").agg(F.sum("n").alias("n"))
        tops = winners(counted, rule)
        if self.inner == "heavy":
            sizes = watched.groupBy("x").agg(F.max("rest").cast("bigint").alias("n_seen"))
            tops = tops.drop("n_seen").alias("a").join(sizes.alias("b"), F.col("a.x").eqNullSafe(F.col("b.x"))).select("a.x", "top", "n_seen")
        per = keys.alias("k").join(tops.alias("c"), F.col("k.x").eqNullSafe(F.col("c.x")), "left")
        row = per.agg(
            F.coalesce(F.sum("w"), F.lit(0)).alias("hits"), F.count("*").alias("groups"),
            F.try_divide(F.sum(F.col("w") * F.coalesce(F.col("top") / F.col("n_seen"), F.lit(0.0))), F.sum("w")).alias("conf"),
        ).crossJoin(self.space())
        n, t = F.lit(self.n), F.lit(max(self.t, 1))
        scope = F.lit(self.n) if fixed else F.col("hits") / t * n
        conf = F.when(F.col("hits") > 0, F.col("conf")).otherwise(F.lit(None) if fixed else F.lit(0.0))
        low = F.when(F.col("hits") == 0, F.array(F.lit("empty_scope" if fixed else "below_resolution"))).otherwise(F.array().cast("array<string>"))
        return result(rule, method or f"two_scan_{self.inner}", row, n, scope, F.coalesce(conf, F.lit(0.0)) * scope, conf, F.col("hits"), F.col("groups"), F.col("space"), F.concat(low, F.array(*[F.lit(f) for f in flags]).cast("array<string>")))

    def space(self) -> DataFrame:
        """space: bytes of the samples and of what is watched."""
        a = self.keys.agg(F.coalesce(F.sum(bytes_of("x", self.keys) + 8), F.lit(0)).alias("a"))
        b = self.watched.agg(F.coalesce(F.sum(bytes_of("y", self.watched) + 8), F.lit(0)).alias("b"))
        return a.crossJoin(b).select((F.col("a") + F.col("b")).cast("bigint").alias("space"))


def two_scan(df: DataFrame, rule: Rule, id_cols, t=T_DEFAULT, z=Z_DEFAULT, inner="reservoir", mode="fixed", seeds=(7, 8), kind="fast", replacement=False, n: int | None = None, times: dict | None = None) -> DataFrame:
    """One result row.

    Three scans: sizes, sample, groups; two where the variable mode is given the
    relation's row count ``n``.  ``times``, if given, gets the seconds of the sizes
    and of the sampling pass.
    """
    began = time.perf_counter()
    n_all, n = (n, n) if n is not None and mode != "fixed" else sizes(df, rule if mode == "fixed" else None)
    if times is not None:
        times["sizes"] = time.perf_counter() - began
    rows = in_scope(df, rule) if mode == "fixed" else df
    held = TwoScanSummary.build(rows, rule.lhs, rule.rhs, id_cols, t, z, inner, seeds, kind, replacement=replacement, n=n, times=times)
    out = held.estimate(rule, fixed=mode == "fixed", method=f"two_scan_{inner}_{mode}")
    if mode == "fixed":  # shares are of the whole relation
        out = out.withColumns({"n": F.lit(n_all).cast("bigint"), "support": F.lit(n / max(n_all, 1)), "kept_share": F.try_divide(F.col("keepers"), F.lit(float(n_all)))})
    return out


def estimate_many(summary: TwoScanSummary, rules: list[Rule]) -> DataFrame:
    """One row per rule (same dependency, different tableaux) from one pass over the summary.

    Every sampled group is evaluated under all rules at once; only then are the
    groups dealt to the rules they match.
    """
    if any(r.lhs != summary.lhs or r.rhs != summary.rhs for r in rules) or summary.inner == "heavy":
        raise ValueError("the rules have the summary's dependency, and its groups were not watched by bounded counters")
    counted = summary.watched.groupBy("x", "y").agg(F.sum("n").alias("n"))
    ok = [F.lit(True) if r.assertion_free else T.admissible(r, T.packed(r)) for r in rules]
    tops = counted.groupBy("x").agg(F.sum("n").alias("n_seen"), F.array(*[F.coalesce(F.max(F.when(o, F.col("n"))), F.lit(0)) for o in ok]).alias("tops"))
    per = summary.keys.alias("k").join(tops.alias("c"), F.col("k.x").eqNullSafe(F.col("c.x")), "left").select("k.x", "w", "n_seen", "tops")
    match = [F.struct(F.lit(i).alias("i"), T.scope(r, lambda n: F.col("x")[n]).alias("hit")) for i, r in enumerate(rules)]
    each = per.select("*", F.explode(F.array(*match)).alias("m")).filter("m.hit").withColumn("c", F.coalesce(F.get("tops", F.col("m.i")) / F.col("n_seen"), F.lit(0.0)))
    found = each.groupBy(F.col("m.i").alias("i")).agg(F.sum("w").alias("hits"), F.count("*").alias("groups"), (F.sum(F.col("w") * F.col("c")) / F.sum("w")).alias("conf"))
    names = summary.keys.sparkSession.createDataFrame([(i, r.name) for i, r in enumerate(rules)], "i int, name string")
    row = names.join(found, "i", "left").crossJoin(summary.space())  # a row a rule by a single one
    row = row.withColumns({c: F.coalesce(c, F.lit(0)) for c in ("hits", "groups")})
    n, t = F.lit(summary.n), F.lit(max(summary.t, 1))
    scope, conf = F.col("hits") / t * n, F.coalesce("conf", F.lit(0.0))
    low = F.when(F.col("hits") == 0, F.array(F.lit("below_resolution"))).otherwise(F.array().cast("array<string>"))
    return result(F.col("name"), f"two_scan_{summary.inner}", row, n, scope, conf * scope, conf, F.col("hits"), F.col("groups"), F.col("space"), low)


def sample_support(summary: TwoScanSummary, rule: Rule) -> DataFrame:
    """t, hits, support estimated from the row sample alone."""
    hits = summary.matching(rule).agg(F.coalesce(F.sum("w"), F.lit(0)).alias("hits"))
    return hits.select(F.lit(summary.t).cast("bigint").alias("t"), "hits", (F.col("hits") / F.lit(max(summary.t, 1))).alias("support"))
