"""Level estimator: one pass, summaries that add up.

Level k samples groups (all their rows) with rate a_k = min(1, 2**-k / eps**2);
a group's level-k membership is its hash against a_k.  Levels of rate 1 hold
the same rows and are stored once, as level -1.  For each level the summary has
Count-Min cells of groups and of (group, consequent) pairs, and the keys of the
frequent pairs, whose frequencies are read off the cells; its size does not
depend on the relation's.  (freq="exact" keeps every pair of every level with
its count instead, for analysis.)  Groups are heavy from eps**2 / 2 of their
level's rows on, pairs from eps**3 / 2 on, as a winner may hold any part of its
group.  A group of support s belongs to the band k with r / 2**(k+1) < s <=
r / 2**k, r random in [1, 2), and is counted from level k: what it keeps over
a_k.  Repeating the extraction for several shifts and taking the median makes
failures rare; the summary stays the same.
"""

from __future__ import annotations

import math
import random
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import tableau as T
from ..functions.hashing import Priority, fast, portable, unit
from ..model import Rule
from ..plans.store import keep
from . import countmin, sampling
from .exact import from_tuples, group_stats, in_scope, pairs, result
from .inner import bytes_of

MAX_LEVELS = 40
#: Most counters that the built-in aggregate keeps.
TRACKED = 1_000_000


def rates(eps: float, levels: int = MAX_LEVELS) -> list[float]:
    return [min(1.0, 2.0**-k / eps**2) for k in range(levels + 1)]


def shared(eps: float, levels: int = MAX_LEVELS) -> int:
    """Levels 0 .. shared have rate 1."""
    return max(k for k, a in enumerate(rates(eps, levels)) if a >= 1)


def _unit(seed, kind: str, *cols) -> Column:
    return unit(portable(seed, *cols)) if kind == "portable" else unit(fast(seed, *cols), 1 << 63)


def assign(x: list[Column], eps: float, levels: int = MAX_LEVELS, seed=5, nested: bool = True, kind: str = "fast") -> Column:
    """Array of the levels a group belongs to, -1 for all of rate 1; a row is in 2 to 3 of them on average."""
    top, a = shared(eps, levels), rates(eps, levels)
    if nested:  # one hash: memberships end at the first rate below it
        h = _unit(seed, kind, *x)
        last = F.floor(F.lit(-2 * math.log2(eps)) - F.log2(F.greatest(h, F.lit(2.0**-60)))).cast("int")
        last = F.least(last, F.lit(levels))
        # the logarithm is only a first guess next to the boundary
        over = F.get(F.lit(a), F.greatest(last, F.lit(0))) < h
        last = F.when(over, last - 1).otherwise(last)
        more = F.when(last > top, F.sequence(F.lit(top + 1), F.greatest(last, F.lit(top + 1)))).otherwise(F.array().cast("array<int>"))
    else:
        more = F.array_compact(F.array(*[F.when(_unit(f"{seed}/{k}", kind, *x) <= a[k], F.lit(k)) for k in range(top + 1, levels + 1)]))
    return F.concat(F.array(F.lit(-1)), more)


def shifts(repeats: int, seed: int) -> list[float]:
    """Values of r in [1, 2); a single one is drawn as well."""
    rng = random.Random(seed)
    return [1 + rng.random() for _ in range(repeats)]


def band(n_x: Column, n, r: float, levels: int = MAX_LEVELS) -> Column:
    """k with r / 2**(k+1) < n_x / n <= r / 2**k, checked by the inequalities themselves."""
    s = n_x.cast("double") / n
    k = F.floor(F.log2(F.lit(r) / s)).cast("int")
    k = F.when(s > F.lit(r) / F.pow(F.lit(2.0), k), k - 1).when(s <= F.lit(r) / F.pow(F.lit(2.0), k + 1), k + 1).otherwise(k)
    return F.greatest(F.lit(0), F.least(k, F.lit(levels)))


@dataclass
class LevelSummary:
    """tuples: level, x, y, n; totals: level, rows; sample: x rows for supports of later tableaux; n rows in all."""

    lhs: list[str]
    rhs: list[str]
    eps: float
    levels: int
    tuples: DataFrame
    totals: DataFrame
    cells: DataFrame | None
    sample: DataFrame | None
    t: int
    n: int
    sketch: tuple | None

    @classmethod
    def build(cls, df: DataFrame, lhs, rhs, eps=0.1, delta=0.1, freq="sketch", id_cols=None, t=0, nested=True, seed=5, kind="fast", levels=MAX_LEVELS, keys="frequent", candidates: int | None = None, shape: tuple[int, int] | None = None) -> LevelSummary:
        """freq: "sketch" (cells and keys), or "exact" counts of the sampled groups.

        keys: "frequent" finds a level's frequent pairs with bounded counters, at
        least ``candidates`` of them (4 / eps**3, twice as many pairs as can be
        heavy); "counted" counts pairs exactly and keeps those that reach half of
        what makes a pair heavy, which gives the same keys in any engine.  shape:
        depth and width of the sketches (from eps and delta).
        """
        rule = Rule(list(lhs), list(rhs))
        more = [F.col(c).alias(f"id_{i}") for i, c in enumerate(id_cols or [])]
        rows = pairs(df, rule, *more)
        x = [F.col("x")[n] for n in rule.x]
        each = rows.select("x", "y", F.explode(assign(x, eps, levels, seed, nested, kind)).alias("level"))
        cells = sketch = None
        if freq == "sketch":
            cells, sketch = cls._cells(each, rule, eps, delta, seed, kind, shape)
            cells = keep(cells)
            # every row of a level is once in each line of a sketch
            totals = cells.filter("sketch = 'x' and depth = 0").groupBy("level").agg(F.sum("cnt").alias("rows"))
            if keys == "counted":
                held = each.groupBy("level", "x", "y").agg(F.count("*").alias("n")).join(F.broadcast(totals), "level")  # one row a level
                tuples = held.filter(F.col("n") >= eps**3 / 4 * F.col("rows")).select("level", "x", "y")
            else:
                tuples = cls._frequent(each, math.ceil(4 / eps**3) if candidates is None else candidates)
        else:
            tuples = each.groupBy("level", "x", "y").agg(F.count("*").alias("n"))
        tuples = keep(tuples)
        if freq != "sketch":
            totals = tuples.groupBy("level").agg(F.sum("n").alias("rows"))
        totals = keep(totals)
        n = totals.filter("level = -1").agg(F.coalesce(F.sum("rows"), F.lit(0))).first()[0]
        sample = None
        if t:
            family = Priority(id_cols, kind)
            p = (portable if kind == "portable" else fast)(7, *[F.col(f"id_{i}") for i in range(len(id_cols))])
            sample = keep(sampling.bottom_k(rows, t, p, family, n, [f"id_{i}" for i in range(len(id_cols))]).select("x"))
        return cls(rule.lhs, rule.rhs, eps, levels, tuples, totals, cells, sample, min(t, n), n, sketch)

    @staticmethod
    def _keys(rule: Rule) -> tuple[list[Column], list[Column]]:
        x = [F.col("level"), *[F.col("x")[n] for n in rule.x]]
        return x, [*x, *[F.col("y")[n] for n in rule.y]]

    @classmethod
    def _cells(cls, each, rule, eps, delta, seed, kind, shape):
        """Cells of both sketches from one scan: a row adds one to each of their lines."""
        depth, width = shape or countmin.shape(eps**3 / 2, delta)
        kx, kxy = cls._keys(rule)
        at = [(s, d, b) for s, k in (("x", kx), ("xy", kxy)) for d, b in enumerate(countmin.bucket_columns(k, depth, width, f"{s}{seed}", kind))]
        hit = F.explode(F.array(*[F.struct(F.lit(s).alias("sketch"), F.lit(d).alias("depth"), b.alias("bucket")) for s, d, b in at])).alias("at")
        return each.select("level", hit).groupBy("level", "at.sketch", "at.depth", "at.bucket").agg(F.count("*").alias("cnt")), (depth, width, seed, kind)

    @classmethod
    def _frequent(cls, each: DataFrame, candidates: int) -> DataFrame:
        """Keys of each level's most frequent pairs, by the built-in bounded counters.

        Keys are dealt by hash to groups of counters, so that the counters of a
        level do not all merge in one task.
        """
        dealt = max(1, min(64, candidates // 64))
        share = candidates / dealt
        own = math.ceil(share + 8 * math.sqrt(share) + 60)  # keys of a level are dealt unevenly
        if 8 * own > TRACKED:
            raise ValueError(f"{candidates} candidates need more than {TRACKED} counters: take a larger eps or keys='counted'")
        js = {"ignoreNullFields": "false"}
        key = F.to_json(F.struct("x", "y"), js)
        kind_of = "struct<x:" + each.schema["x"].dataType.simpleString() + ",y:" + each.schema["y"].dataType.simpleString() + ">"
        rows = each.select("level", key.alias("key")).withColumn("deal", F.pmod(F.xxhash64("key"), F.lit(dealt)))
        held = rows.groupBy("level", "deal").agg(F.expr(f"approx_top_k(key, {own}, {8 * own})").alias("top"))
        return held.select("level", F.explode("top.item").alias("key")).select("level", F.from_json("key", kind_of).alias("k")).select("level", "k.x", "k.y")

    def frequencies(self) -> DataFrame:
        """level, x, y, n_xy, n_x."""
        rule = Rule(self.lhs, self.rhs)
        if self.cells is None:
            per = self.tuples.groupBy("level", "x").agg(F.sum("n").alias("n_x"))
            t, p = self.tuples.alias("t"), per.alias("p")
            hit = t.join(p, (F.col("t.level") == F.col("p.level")) & F.col("t.x").eqNullSafe(F.col("p.x")))
            return hit.select("t.level", "t.x", "t.y", F.col("t.n").alias("n_xy"), "n_x")
        depth, width, seed, kind = self.sketch
        kx, kxy = self._keys(rule)
        side = lambda s: self.cells.filter(F.col("sketch") == s).drop("sketch")
        a = countmin.estimate(side("xy"), self.tuples, kxy, depth, width, f"xy{seed}", kind, ["level"]).withColumnRenamed("est", "n_xy")
        b = countmin.estimate(side("x"), self.tuples.select("level", "x").distinct(), kx, depth, width, f"x{seed}", kind, ["level"]).withColumnRenamed("est", "n_x")
        hit = a.alias("t").join(b.alias("p"), (F.col("t.level") == F.col("p.level")) & F.col("t.x").eqNullSafe(F.col("p.x")))
        return hit.select("t.level", "t.x", "t.y", "n_xy", "n_x")

    def heavy(self, share: float | None = None, pair_share: float | None = None) -> DataFrame:
        """Frequencies of groups that reach ``share`` of their level's rows (eps**2 / 2) and pairs that reach ``pair_share`` (eps times that)."""
        share = self.eps**2 / 2 if share is None else share
        pair_share = self.eps * share if pair_share is None else pair_share
        hit = self.frequencies().alias("f").join(F.broadcast(self.totals).alias("t"), "level")  # one row a level
        return hit.filter((F.col("n_x") >= share * F.col("rows")) & (F.col("n_xy") >= pair_share * F.col("rows"))).drop("rows")

    def kept(self, rule: Rule, r: float, share: float | None = None) -> DataFrame:
        """x, k, kept, rate: the groups the bands pick, from one shift."""
        a = rates(self.eps, self.levels)
        top = shared(self.eps, self.levels)
        found = self.heavy(share).filter(T.scope(rule, lambda n: F.col("x")[n]))
        found = found.withColumn("k", band(F.col("n_x"), max(self.n, 1), r, self.levels))
        found = found.filter(F.col("level") == F.when(F.col("k") <= top, F.lit(-1)).otherwise(F.col("k")))
        ok = F.lit(True) if rule.assertion_free else T.admissible(rule, T.packed(rule))
        per = found.groupBy("x", "k").agg(F.coalesce(F.max(F.when(ok, F.col("n_xy"))), F.lit(0)).alias("kept"))
        return per.withColumn("rate", F.get(F.lit(a), F.col("k")))

    def estimate(self, rule: Rule, repeats: int = 1, seed: int = 3, share: float | None = None, fixed: bool = False, method: str | None = None) -> DataFrame:
        """One result row: the median over shifts."""
        one = None
        found = self.heavy(share)
        held = LevelSummary(**{**self.__dict__, "tuples": self.tuples})
        found = keep(found)
        held.heavy = lambda share=None: found  # extraction differs by the shift only
        for r in shifts(repeats, seed):
            part = held.kept(rule, r).agg(F.coalesce(F.sum(F.col("kept") / F.col("rate")), F.lit(0.0)).alias("kept"), F.count("*").alias("groups"))
            one = part if one is None else one.union(part)
        space = self.tuples.agg(F.coalesce(F.sum(bytes_of("x", self.tuples) + bytes_of("y", self.tuples) + 8), F.lit(0)).alias("space"))
        if self.cells is not None:  # keys and cells of 8 bytes
            space = space.crossJoin(self.cells.agg((F.count("*") * 8).alias("c"))).select((F.col("space") + F.col("c")).alias("space"))
        row = one.agg(F.median("kept").alias("kept"), F.max("groups").alias("groups")).crossJoin(space)
        if fixed or self.sample is None:
            scope = F.lit(float(self.n))
        else:
            row = row.crossJoin(self.sample.agg(F.count_if(T.scope(rule, lambda n: F.col("x")[n])).alias("hits")))
            scope = F.col("hits") * (self.n / max(self.t, 1))
        share = F.try_divide(F.col("kept"), scope)
        conf = F.when(share > 1, 1.0).otherwise(share)  # an empty scope stays null
        return result(rule, method or "levels", row, F.lit(self.n), scope, F.col("kept"), conf, None, F.col("groups"), F.col("space"))

    def merge(self, other: LevelSummary) -> LevelSummary:
        """Summary of both relations' rows (same parameters)."""
        if self.cells is not None:
            tuples, cells = self.tuples.unionByName(other.tuples).distinct(), countmin.merge(self.cells, other.cells)
        else:
            tuples, cells = self.tuples.unionByName(other.tuples).groupBy("level", "x", "y").agg(F.sum("n").alias("n")), None
        totals = self.totals.unionByName(other.totals).groupBy("level").agg(F.sum("rows").alias("rows"))
        return LevelSummary(self.lhs, self.rhs, self.eps, self.levels, keep(tuples), keep(totals), keep(cells) if cells is not None else None, None, 0, self.n + other.n, self.sketch)

    def error_parts(self, df: DataFrame, rule: Rule, r: float = 1.5, share: float | None = None) -> DataFrame:
        """Rows by cause: part, groups, amount (in rows kept), against the truth of ``df``.

        frequency: groups found in their own band; missed: of sampled groups not
        found; wrong: found but not of that band.
        """
        truth = group_stats(df, rule).withColumn("true_k", band(F.col("n_x"), max(self.n, 1), r, self.levels))
        x = [F.col("x")[n] for n in rule.x]
        found = self.kept(rule, r, share).withColumnRenamed("kept", "est")
        both = truth.alias("t").join(found.alias("f"), F.col("t.x").eqNullSafe(F.col("f.x")), "full_outer")
        part = F.when(F.col("f.k").isNull(), F.lit("missed")).when(F.col("t.true_k").isNull() | (F.col("t.true_k") != F.col("f.k")), F.lit("wrong")).otherwise(F.lit("frequency"))
        amount = F.abs(F.coalesce(F.col("est") / F.col("rate"), F.lit(0.0)) - F.when(part == "frequency", F.col("t.kept") / F.col("rate")).otherwise(F.when(part == "missed", F.col("t.kept")).otherwise(F.lit(0.0))))
        return both.select(part.alias("part"), amount.alias("amount")).groupBy("part").agg(F.count("*").alias("groups"), F.sum("amount").alias("amount"))


def levels(df: DataFrame, rule: Rule, eps=0.1, delta=0.1, mode="fixed", repeats=1, heavy_share=None, nested=True, freq="sketch", seed=5, shift_seed=3, kind="fast", id_cols=None, t=2500, max_levels=MAX_LEVELS, keys="frequent", candidates=None, shape=None) -> DataFrame:
    """One result row."""
    n_all = df.count() if mode == "fixed" and not rule.unconditional else None
    rows = in_scope(df, rule) if mode == "fixed" else df
    held = LevelSummary.build(rows, rule.lhs, rule.rhs, eps, delta, freq, id_cols, t if mode == "variable" else 0, nested, seed, kind, max_levels, keys, candidates, shape)
    out = held.estimate(rule, repeats, shift_seed, heavy_share, mode == "fixed", f"levels_{freq}_{mode}")
    if n_all is not None:
        out = out.withColumns({"n": F.lit(n_all).cast("bigint"), "support": F.lit(held.n / max(n_all, 1)), "kept_share": F.try_divide(F.col("keepers"), F.lit(float(n_all)))})
    return out
