"""Suffix estimator: is a row's consequent the winner of what follows in its group?

Order the rows of each group.  Row i scores 1 if its consequent is, strictly,
the most frequent admissible one among row i and the rows after it.  With M the
largest admissible count of a suffix, the score is M(i) - M(i + 1), so the
scores of a group sum to what the group keeps, and the mean score over a uniform
sample of rows estimates the confidence.

Sampled positions of a group cut it into intervals; a sampled row is an interval
of its own.  Every row falls into one interval, found by binary search in its
group's positions, so a hot group with many samples is read once.
"""

from __future__ import annotations

import heapq
import math
import random
import time
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import tableau as T
from ..functions.hashing import Priority
from ..model import Rule
from ..plans.store import keep
from . import sampling
from .exact import in_scope, pairs, result, sizes
from .inner import bytes_of
from .spacesaving import frequent


def _ok(rule: Rule):
    return F.lit(True) if rule.assertion_free else T.admissible(rule, T.packed(rule))


def suffix_indicator(df: DataFrame, rule: Rule, order_by: list[str]) -> DataFrame:
    """Rows in scope with ``x``, ``y``, ``ord`` and ``score`` (0 or 1)."""
    rows = pairs(in_scope(df, rule), rule, F.struct(*[F.col(c) for c in order_by]).alias("ord")).withColumn("ok", _ok(rule))
    back = Window.partitionBy("x", "y").orderBy(F.desc("ord")).rowsBetween(Window.unboundedPreceding, 0)
    whole = Window.partitionBy("x").orderBy(F.desc("ord"))
    rows = rows.withColumn("c", F.when(F.col("ok"), F.count("*").over(back)).otherwise(0))
    rows = rows.withColumn("m", F.max("c").over(whole.rowsBetween(Window.unboundedPreceding, 0)))
    return rows.withColumn("score", (F.col("m") - F.coalesce(F.lag("m").over(whole), F.lit(0))).cast("int")).select("x", "y", "ord", "score")


def suffix_exact(df: DataFrame, rule: Rule, order_by: list[str]) -> DataFrame:
    """One result row; the sum of all scores is what exact evaluation keeps."""
    total = suffix_indicator(df, rule, order_by).agg(F.count("*").alias("scope"), F.coalesce(F.sum("score"), F.lit(0)).alias("kept"))
    row = total.crossJoin(df.agg(F.count("*").alias("n_all")))  # two single rows
    return result(rule, "suffix_exact", row, F.col("n_all"), F.col("scope"), F.col("kept"), sampled=F.col("scope"))


def interval(positions, ord_, most: int):
    """How many of the sorted ``positions``, at most ``most``, are <= ``ord_``, by binary search."""
    step = lambda lo, s: F.when((lo + s <= F.size(positions)) & (F.get(positions, lo + s - 1) <= ord_), lo + s).otherwise(lo)
    return F.aggregate(F.array(*[F.lit(1 << b) for b in range(max(most, 1).bit_length() - 1, -1, -1)]), F.lit(0), step)


def intervals(rows: DataFrame, positions: DataFrame, n_keys: int, most: int) -> DataFrame:
    """``rows`` of sampled groups at or after their first sampled row, with ``iv`` and ``later``, the sampled rows after it.

    ``most`` is the greatest number of positions of a group.

    iv is 2p for the p-th sampled row itself (p from 1) and 2p + 1 for the rows
    between it and the next.
    """
    hit = sampling.with_keys(rows, positions, n_keys)
    p = interval(F.col("positions"), F.col("ord"), most)
    hit = hit.withColumn("p", p).filter("p > 0")
    return hit.withColumn("iv", 2 * F.col("p") + (F.get("positions", F.col("p") - 1) != F.col("ord")).cast("int")).withColumn("later", F.size("positions") - F.col("p")).drop("p", "positions")


def _exact_scores(cut: DataFrame, rule: Rule) -> DataFrame:
    """x, iv, score of sampled rows from exact suffix counts."""
    counted = cut.groupBy("x", "y", "iv").agg(F.count("*").alias("n")).withColumn("ok", _ok(rule))
    back = Window.partitionBy("x", "y").orderBy(F.desc("iv")).rowsBetween(Window.unboundedPreceding, 0)
    counted = counted.withColumn("c", F.when(F.col("ok"), F.sum("n").over(back)).otherwise(0))
    per = counted.groupBy("x", "iv").agg(F.max("c").alias("c"))
    whole = Window.partitionBy("x").orderBy(F.desc("iv"))
    per = per.withColumn("m", F.max("c").over(whole.rowsBetween(Window.unboundedPreceding, 0)))
    per = per.withColumn("score", (F.col("m") - F.coalesce(F.lag("m").over(whole), F.lit(0))).cast("int"))
    return per.filter("iv % 2 = 0").select("x", "iv", "score")


def _reservoir_scores(cut: DataFrame, rule: Rule, z: int, gap: float, size: int) -> DataFrame:
    """x, iv, score from the z rows of least priority of every suffix.

    With many sampled rows after an interval, each standing for ``gap`` rows, only
    priorities under a threshold can be among the least of any suffix that holds
    it; ``size`` is the range of priorities.  That bounds what tasks send for the
    intervals of a hot group.

    Each interval hands on its z rows of least priority; the fold from the last
    interval to the first merges them, one group (at most 2 z rows per sampled
    row) at a time.
    """
    w = Window.partitionBy("x", "iv").orderBy("prio")
    bound = (z + 8 * math.sqrt(z) + 60) / (F.col("later") * (gap / 2)) * float(size)
    cut = cut.filter((F.col("later") < 64) | (F.col("iv") % 2 == 0) | (F.col("prio") < bound)) if gap > 1 else cut
    few = cut.withColumn("ok", _ok(rule)).withColumn("k", F.row_number().over(w)).filter(F.col("k") <= z)
    mark = F.hex(F.xxhash64(F.to_json("y", {"ignoreNullFields": "false"}))).alias("mark")
    few = few.select("x", F.to_json("x", {"ignoreNullFields": "false"}).alias("key"), "iv", "prio", "ok", mark)

    # sorted by iv from the end; at most 2 z rows per sampled row stand in a list
    lists = few.drop("x").groupBy("key").agg(F.sort_array(F.collect_list(F.struct((-F.col("iv")).alias("back"), "prio", "mark", "ok"))).alias("rows"))

    def fold(batches):
        for b in batches:
            flat = b.column(1).flatten()
            back, prio, mark, good = (flat.field(k).to_pylist() for k in range(4))
            keys, ivs, scores, at = [], [], [], 0
            for key, n in zip(b.column(0).to_pylist(), b.column(1).value_lengths().to_pylist()):
                held: list[tuple] = []  # the z rows of least priority so far
                lo, end = at, at + n
                while lo < end:
                    hi = lo + 1
                    while hi < end and back[hi] == back[lo]:
                        hi += 1
                    held = heapq.nsmallest(z, [*held, *zip(prio[lo:hi], mark[lo:hi], good[lo:hi])])
                    if back[lo] % 2 == 0:
                        counts: dict = {}
                        for _, m, ok in held:
                            if ok:
                                counts[m] = counts.get(m, 0) + 1
                        own = counts.pop(mark[lo], 0)
                        keys.append(key), ivs.append(-back[lo]), scores.append(int(good[lo] and own > max(counts.values(), default=0)))
                    lo = hi
                at = end
            yield pa.record_batch([pa.array(keys, pa.string()), pa.array(ivs, pa.int32()), pa.array(scores, pa.int32())], ["key", "iv", "score"])

    return lists.mapInArrow(fold, "key string, iv int, score int")


def _heavy_scores(cut: DataFrame, rule: Rule, capacity: int) -> DataFrame:
    """x, iv, score from bounded counters per interval, added up from the end."""
    keyed = cut.select(F.struct("x", "iv").alias("x"), "y")
    found = frequent(keyed, capacity).select(F.col("x.x").alias("x"), F.col("x.iv").alias("iv"), "y", (F.col("n") - F.col("error")).alias("n")).withColumn("ok", _ok(rule))
    back = Window.partitionBy("x", "y").orderBy(F.desc("iv")).rowsBetween(Window.unboundedPreceding, 0)
    found = found.withColumn("c", F.when(F.col("ok"), F.sum("n").over(back)).otherwise(0))
    per = found.groupBy("x", "iv").agg(F.max("c").alias("c"))
    whole = Window.partitionBy("x").orderBy(F.desc("iv"))
    per = per.withColumn("m", F.max("c").over(whole.rowsBetween(Window.unboundedPreceding, 0)))
    per = per.withColumn("score", (F.col("m") > F.coalesce(F.lag("m").over(whole), F.lit(0))).cast("int"))
    return per.filter("iv % 2 = 0").select("x", "iv", "score")


def suffix(df: DataFrame, rule: Rule, id_cols, order_by, t: int = 2500, z: int | None = 20, inner: str | None = None, mode: str = "fixed", seeds=(7, 8), kind="fast", n: int | None = None, times: dict | None = None) -> DataFrame:
    """One result row.  z=None counts suffixes exactly; inner="heavy" uses z bounded counters.

    The tableau of the variable mode is applied after sampling: groups outside
    the scope drop out of the mean; given the relation's row count ``n`` it needs
    no scan for the sizes.  ``times``, if given, gets the seconds of the sizes and of
    the sampling pass.
    """
    family = Priority(id_cols, kind)
    began = time.perf_counter()
    n_all, n = (n, n) if n is not None and mode != "fixed" else sizes(df, rule if mode == "fixed" else None)
    sized = time.perf_counter()
    base = in_scope(df, rule) if mode == "fixed" else df
    ties = [f"id_{i}" for i in range(len(id_cols))]
    ids = [F.col(c).alias(k) for c, k in zip(id_cols, ties)]
    # the row identity closes the order, so that no two rows of a group tie
    ord_ = F.struct(*[F.col(c) for c in order_by], *ids).alias("ord")
    rows = pairs(base, rule, family(seeds[0]).alias("p1"), family(seeds[1]).alias("prio"), ord_, *ids)
    sample = keep(sampling.bottom_k(rows.select("x", "y", "p1", "ord", *ties), t, F.col("p1"), family, n, ties).select("x", "y", "ord"))
    if times is not None:
        times |= {"sizes": sized - began, "sample": time.perf_counter() - sized}
    hit = sample.filter(T.scope(rule, lambda a: F.col("x")[a]))
    positions = hit.groupBy("x").agg(F.array_sort(F.collect_set("ord")).alias("positions"))
    most = positions.agg(F.coalesce(F.max(F.size("positions")), F.lit(0))).first()[0]
    cut = intervals(rows.select("x", "y", "prio", "ord"), positions, t, most)
    if inner == "heavy":
        scores = _heavy_scores(cut, rule, z or 20)
    elif z is None:
        scores = _exact_scores(cut, rule)
    else:
        scores = _reservoir_scores(cut, rule, z, n / max(t, 1), family.range)
    got = scores.agg(F.count("*").alias("scored"), F.coalesce(F.sum("score"), F.lit(0)).alias("s"))
    seen = hit.agg(F.count("*").alias("hits"), F.count_distinct("x").alias("groups"), F.coalesce(F.sum(bytes_of("x", sample) + bytes_of("y", sample)), F.lit(0)).alias("b"))
    row = got.crossJoin(seen)
    conf = F.try_divide(F.col("s").cast("double"), F.col("hits").cast("double"))
    conf = conf if mode == "fixed" else F.coalesce(conf, F.lit(0.0))
    scope = F.lit(n) if mode == "fixed" else F.col("hits") * (n / max(1, min(t, n)))
    flags = F.when(F.col("hits") == 0, F.array(F.lit("empty_scope" if mode == "fixed" else "below_resolution"))).otherwise(F.array().cast("array<string>"))
    name = f"suffix_{inner or ('exact_counts' if z is None else 'reservoir')}_{mode}"
    return result(rule, name, row, F.lit(n_all), scope, F.coalesce(conf, F.lit(0.0)) * scope, conf, F.col("hits"), F.col("groups"), F.col("b") + F.col("hits") * (z or 0) * 16, flags)


class OnePass:
    """The estimator over one arrival sequence, row by row: t sampled rows, a z-row reservoir of each one's suffix."""

    def __init__(self, t: int, z: int, seed: int):
        self.t, self.z, self.rng, self.n = t, z, random.Random(seed), 0
        self.samples: list[list] = []  # [x, y, ok, seen in suffix, reservoir of (y, ok)]
        self.by_x: dict = {}

    def add(self, x, y, ok: bool) -> None:
        self.n += 1
        for s in self.by_x.get(x, ()):
            self._watch(s, y, ok)
        if len(self.samples) < self.t:
            self._start(len(self.samples), x, y, ok)
        elif (k := self.rng.randrange(self.n)) < self.t:
            old = self.samples[k]
            self.by_x[old[0]].remove(old)
            if not self.by_x[old[0]]:
                del self.by_x[old[0]]
            self._start(k, x, y, ok)

    def _start(self, k: int, x, y, ok) -> None:
        s = [x, y, ok, 0, []]
        self._watch(s, y, ok)
        self.samples[k : k + 1] = [s]
        self.by_x.setdefault(x, []).append(s)

    def _watch(self, s: list, y, ok) -> None:
        s[3] += 1
        if len(s[4]) < self.z:
            s[4].append((y, ok))
        elif (k := self.rng.randrange(s[3])) < self.z:
            s[4][k] = (y, ok)

    def score(self) -> int:
        total = 0
        for _, y, ok, _, held in self.samples:
            counts: dict = {}
            for v, good in held:
                if good:
                    counts[v] = counts.get(v, 0) + 1
            own = counts.pop(y, 0)
            total += bool(ok) and own > max(counts.values(), default=0)
        return total


def suffix_one_pass(df: DataFrame, rule: Rule, order_by, shards: int = 8, t: int = 2500, z: int = 20, seed: int = 7) -> DataFrame:
    """One result row from one scan and one shuffle: groups are dealt to shards, each read once in order.

    Shards are strata: their means are weighted by their rows.
    """
    rows = pairs(in_scope(df, rule), rule, F.struct(*[F.col(c) for c in order_by]).alias("ord")).withColumn("ok", _ok(rule))
    js = {"ignoreNullFields": "false"}
    rows = rows.select(F.to_json("x", js).alias("x"), F.to_json("y", js).alias("y"), "ok", "ord").withColumn("shard", F.pmod(F.xxhash64("x"), F.lit(shards)).cast("int"))
    dealt = rows.repartition(shards, "shard").sortWithinPartitions("shard", "ord").select("shard", "x", "y", "ok")
    share = -(-t // shards)

    def run(batches):
        held: dict[int, OnePass] = {}
        for b in batches:
            for shard, x, y, ok in zip(*(c.to_pylist() for c in b.columns)):
                if shard not in held:
                    held[shard] = OnePass(share, z, zlib.crc32(f"{seed}/{shard}".encode()))
                held[shard].add(x, y, ok)
        out = [(k, s.n, len(s.samples), s.score()) for k, s in held.items()]
        yield pa.record_batch([pa.array(list(c), pa.int64()) for c in (zip(*out) if out else ((), (), (), ()))], ["shard", "n", "t", "s"])

    per = dealt.mapInArrow(run, "shard long, n long, t long, s long")
    total = per.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("scope"), F.coalesce(F.sum("t"), F.lit(0)).alias("hits"), F.coalesce(F.sum(F.col("n") * F.col("s") / F.col("t")), F.lit(0.0)).alias("kept"))
    row = total.crossJoin(df.agg(F.count("*").alias("n_all")))
    return result(rule, "suffix_one_pass", row, F.col("n_all"), F.col("scope"), F.col("kept"), sampled=F.col("hits"), space=F.col("hits") * (z + 1) * 16)
