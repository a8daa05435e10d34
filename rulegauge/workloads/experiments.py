"""Experiments: how error, space and time move with each parameter.

An experiment is a list of settings; each is run over several seeds, and its row
has the mean estimate and error, the summary's bytes and the seconds.  Accuracy
runs share the session from a few threads, since each is a chain of small jobs;
runs whose seconds are the point go one after the other.  The registered queries
use ``ROWS`` generated rows and ``SEEDS``; ``full`` repeats them at any size.
"""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import measures
from ..functions.measures import fit_to_budget
from ..model import Pattern, Rule
from ..operators import baselines, levels, suffix, two_scan
from ..operators.exact import exact
from ..plans import inspect
from ..plans.store import keep
from ..sources import synth, views
from ..sources.tables import read
from ..sources.views import LINE_ID, retail, retail_rule, web, web_rule

XY = Rule(["x"], ["y"], name="synthetic")
SYN_ID = ["gid", "pos"]
ROWS = 100_000
#: Summary bytes in the proportion of 1.2 MB to a million rows.
BUDGET = 120_000
SEEDS = (1, 2, 3, 4, 5)
SKEWS = (0.2, 0.6, 1.0, 1.4, 1.8)
THREADS = 6
SCHEMA = "setting string, method string, parameter double, seed int, estimate double, truth double, error double, space_bytes bigint, seconds double"
ALL = ("two_scan", "suffix", "levels", "row_sample", "group_sample")

Q: dict = {}


def add(name: str):
    return lambda fn: Q.setdefault(name, fn)


def methods(df: DataFrame, rule: Rule, ids: list[str], order: list[str], t: int, z: int, m: int, seed: int, mode: str = "fixed", eps: float = 0.1, shape=None, t_group: int | None = None) -> dict:
    """Each method as a call that gives its result row."""
    s = (seed, seed + 1000)
    return {
        "two_scan": lambda: two_scan.two_scan(df, rule, ids, t, z, mode=mode, seeds=s),
        "suffix": lambda: suffix.suffix(df, rule, ids, order, t, z, mode=mode, seeds=s),
        "levels": lambda: levels.levels(df, rule, eps, mode=mode, id_cols=ids, t=t, seed=seed, shift_seed=seed, max_levels=20, repeats=5, shape=shape),
        "row_sample": lambda: baselines.row_sample(df, rule, ids, m, seed, mode=mode),
        "group_sample": lambda: baselines.group_sample(df, rule, ids, t_group or t, z, seeds=s, mode=mode),
    }


def of_budget(df: DataFrame, rule: Rule, ids: list[str], order: list[str], budget: int, seed: int, x_bytes: int = 8, y_bytes: int = 8, mode: str = "fixed") -> dict:
    """The methods with parameters that make each summary take ``budget`` bytes."""
    fit = {k: fit_to_budget(k, budget, x_bytes, y_bytes) for k in ALL}
    level = fit["levels"]
    return methods(df, rule, ids, order, fit["two_scan"]["t"], 20, fit["row_sample"]["m"], seed, mode, level["eps"], level["shape"], fit["group_sample"]["t"])


def measured(spark: SparkSession, runs, threads: int = THREADS) -> DataFrame:
    """``runs``: (setting, method, parameter, seed, truth, call); one row each."""

    def one(run):
        setting, method, parameter, seed, truth, call = run
        began = time.perf_counter()
        r = call().first()
        c = r["confidence"] if r["confidence"] is not None else 0.0
        return setting, method, float(parameter), seed, float(c), float(truth), abs(c - truth), r["space_bytes"], time.perf_counter() - began

    with ThreadPoolExecutor(threads) as pool:
        return spark.createDataFrame(list(pool.map(one, runs)), SCHEMA)


def averaged(runs: DataFrame) -> DataFrame:
    """One row a setting, method and parameter: means over the seeds."""
    mean = [F.round(F.avg(c), 6).alias(c) for c in ("estimate", "truth", "error", "space_bytes", "seconds")]
    return runs.groupBy("setting", "method", "parameter").agg(F.count("*").alias("runs"), *mean).orderBy("setting", "method", "parameter")


def truth_of(df: DataFrame, rule: Rule) -> float:
    return exact(df, rule).first()["confidence"]


def skew(spark: SparkSession, n: int = ROWS, zs=SKEWS, kind: int = 1, budget: int = BUDGET, seeds=SEEDS, only=ALL) -> DataFrame:
    """Methods with equal space on Zipf-sized groups, against the skew."""
    runs = []
    for z in zs:
        df = keep(synth.syn(spark, n, z, kind))
        truth = truth_of(df, XY)
        runs += [(f"family{kind}", k, z, s, truth, of_budget(df, XY, SYN_ID, ["pos"], budget, s)[k]) for k in only for s in seeds]
    return measured(spark, runs)


def space(spark: SparkSession, df: DataFrame, rule: Rule, ids, order, budgets, seeds=SEEDS, only=ALL, x_bytes: int = 8, y_bytes: int = 8, setting: str | None = None) -> DataFrame:
    """Error against the summary's bytes."""
    truth = truth_of(df, rule)
    return measured(spark, [(setting or rule.name, k, b, s, truth, of_budget(df, rule, ids, order, b, s, x_bytes, y_bytes)[k]) for b in budgets for k in only for s in seeds])


def sample_size(spark: SparkSession, df: DataFrame, rule: Rule, ids, order, ts, z: int = 20, seeds=SEEDS, which=("two_scan", "suffix")) -> DataFrame:
    """Error against t."""
    truth = truth_of(df, rule)
    return measured(spark, [(rule.name, k, t, s, truth, methods(df, rule, ids, order, t, z, 1, s)[k]) for k in which for t in ts for s in seeds])


def reservoir_size(spark: SparkSession, df: DataFrame, rule: Rule, ids, order, zs, t: int = 1000, seeds=SEEDS, which=("two_scan", "suffix")) -> DataFrame:
    """Error against z."""
    truth = truth_of(df, rule)
    return measured(spark, [(rule.name, k, z, s, truth, methods(df, rule, ids, order, t, z, 1, s)[k]) for k in which for z in zs for s in seeds])


def by_support(spark: SparkSession, df: DataFrame, rules: list[Rule], ids, order, t: int = 1000, seeds=SEEDS, which=("two_scan", "suffix", "group_sample"), modes=("variable",)) -> DataFrame:
    """Error against the support of tableaux that come later (variable) or are known beforehand (fixed)."""
    runs = []
    for r in rules:
        e = exact(df, r).first()
        runs += [(f"{r.name}/{m}", k, e["support"], s, e["confidence"] or 0.0, methods(df, r, ids, order, t, 20, 1, s, m)[k]) for m in modes for k in which for s in seeds]
    return measured(spark, runs)


def support_rules() -> list[Rule]:
    """One to six types, alone and with a few countries."""
    types = ["ECONOMY", "STANDARD", "PROMO", "MEDIUM", "LARGE", "SMALL"]
    rule = lambda k, n: Rule(views.RETAIL_X, views.RETAIL_Y, [Pattern(type=types[:k], **({"country": [f"NATION_{i}" for i in range(1, n + 1)]} if n else {}))], f"types_{k}_countries_{n or 'all'}")
    return [rule(k, n) for k, n in ((6, 0), (4, 0), (2, 0), (1, 0), (2, 8), (1, 8), (1, 2))]


def day_rules() -> list[Rule]:
    return [Rule(["obj", "day", "hour"], ["size"], [Pattern(day=list(range(10, 10 + k)))], f"days_{k}") for k in (20, 10, 5, 2, 1)]


def times(spark: SparkSession, df: DataFrame, rule: Rule, ids, order, ts, zs, runs: int = 1) -> DataFrame:
    """Seconds of each pass against t and z, one run after the other."""
    rows = []
    for kind, t, z in [*(("t", t, 20) for t in ts), *(("z", 2500, z) for z in zs)]:
        for name in ("two_scan", "suffix"):
            for _ in range(runs):
                took: dict[str, float] = {}
                began = time.perf_counter()
                if name == "two_scan":
                    two_scan.two_scan(df, rule, ids, t, z, times=took).first()
                else:
                    suffix.suffix(df, rule, ids, order, t, z, times=took).first()
                whole = time.perf_counter() - began
                rows.append((kind, name, float(t if kind == "t" else z), took["sizes"], took["sample"], whole - took["sizes"] - took["sample"], whole))
    made = spark.createDataFrame(rows, "against string, method string, parameter double, sizes_seconds double, pass1_seconds double, pass2_seconds double, seconds double")
    return made.groupBy("against", "method", "parameter").agg(*[F.round(F.avg(c), 3).alias(c) for c in made.columns[3:]]).orderBy("against", "method", "parameter")


@add("sweep_skew_family1")
def _(spark, sf):
    """All five methods in equal space."""
    return averaged(skew(spark))


@add("sweep_skew_family2")
def _(spark, sf):
    return averaged(skew(spark, zs=(0.4, 0.8, 1.8), kind=2, only=("two_scan", "suffix")))


@add("sweep_space")
def _(spark, sf):
    return averaged(space(spark, keep(synth.syn(spark, ROWS, 0.8)), XY, SYN_ID, ["pos"], (30_000, 120_000, 480_000), seeds=SEEDS[:3]))


@add("sweep_space_retail")
def _(spark, sf):
    return averaged(space(spark, keep(retail(spark, sf)), retail_rule("all"), LINE_ID, ["l_shipdate"], (100_000, 400_000, 1_600_000), SEEDS[:2], x_bytes=80, y_bytes=12))


@add("sweep_t_retail")
def _(spark, sf):
    return averaged(sample_size(spark, keep(retail(spark, sf)), retail_rule("economy"), LINE_ID, ["l_shipdate"], (100, 400, 1600), seeds=SEEDS[:3]))


@add("sweep_t_synthetic")
def _(spark, sf):
    return averaged(sample_size(spark, keep(synth.syn(spark, ROWS, 0.8)), XY, SYN_ID, ["pos"], (100, 400, 1600), seeds=SEEDS[:3]))


@add("sweep_z_retail")
def _(spark, sf):
    return averaged(reservoir_size(spark, keep(retail(spark, sf)), retail_rule("economy"), LINE_ID, ["l_shipdate"], (1, 5, 10, 20, 40), seeds=SEEDS[:2]))


@add("sweep_z_synthetic")
def _(spark, sf):
    return averaged(reservoir_size(spark, keep(synth.syn(spark, ROWS, 0.8)), XY, SYN_ID, ["pos"], (1, 5, 10, 20, 40), seeds=SEEDS[:2]))


@add("sweep_level_space")
def _(spark, sf):
    """Sketches of several sizes at three skews, and on retail."""
    parts = [space(spark, keep(synth.syn(spark, ROWS, z)), XY, SYN_ID, ["pos"], (60_000, 240_000, 960_000), SEEDS[:2], ("levels",), setting=f"family1 z={z}") for z in (0.4, 0.8, 1.8)]
    parts.append(space(spark, keep(retail(spark, sf)), retail_rule("all"), LINE_ID, ["l_shipdate"], (240_000, 960_000, 3_840_000), SEEDS[:2], ("levels",), 80, 12))
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return averaged(out)


@add("sweep_support_third")
def _(spark, sf):
    """A tableau of about a third of the rows, known beforehand or supplied later, in equal space."""
    rows, rule = keep(retail(spark, sf)), retail_rule("third")
    truth = truth_of(rows, rule)
    runs = [(f"third/{m}", k, 400_000, s, truth, of_budget(rows, rule, LINE_ID, ["l_shipdate"], 400_000, s, 80, 12, m)[k]) for m in ("fixed", "variable") for k in ("two_scan", "suffix", "group_sample") for s in SEEDS]
    return averaged(measured(spark, runs))


@add("sweep_support_retail")
def _(spark, sf):
    return averaged(by_support(spark, keep(retail(spark, sf)), support_rules(), LINE_ID, ["l_shipdate"], seeds=SEEDS[:2]))


@add("sweep_support_web")
def _(spark, sf):
    return averaged(by_support(spark, keep(web(spark, sf)), day_rules(), ["event_id"], ["ts"], seeds=SEEDS[:2]))


@add("sweep_web_month")
def _(spark, sf):
    """The month's log: every method with the default sizes, and t below them."""
    rows, rule = keep(web(spark, sf)), web_rule()
    truth = truth_of(rows, rule)
    return averaged(measured(spark, [("web_month", k, t, s, truth, methods(rows, rule, ["event_id"], ["ts"], t, 20, t, s)[k]) for k in ALL for t in (500, 2500) for s in SEEDS[:3]]))


@add("sweep_time_vs_t")
def _(spark, sf):
    """Seconds of sizes, first pass and second pass against t and z; the relation is read as it is stored."""
    return times(spark, retail(spark, sf), retail_rule("all"), LINE_ID, ["l_shipdate"], (500, 1000, 2500, 5000), (5, 80))


@add("measure_query_time")
def _(spark, sf):
    """Seconds to build a summary, and to answer a later tableau from it."""
    rows = retail(spark, sf)
    rows_of = []
    for name, build in (
        ("two_scan", lambda: two_scan.TwoScanSummary.build(rows, views.RETAIL_X, views.RETAIL_Y, LINE_ID)),
        ("levels", lambda: levels.LevelSummary.build(rows, views.RETAIL_X, views.RETAIL_Y, 0.2, id_cols=LINE_ID, t=2500, levels=20)),
    ):
        held, built = measures.timed(build)
        for kind in ("all", "economy", "third"):
            row, asked = measures.timed(lambda h=held, k=kind: h.estimate(retail_rule(k)).first())
            rows_of.append((name, kind, built, asked, row["space_bytes"]))
    return spark.createDataFrame(rows_of, "method string, tableau string, build_seconds double, query_seconds double, space_bytes bigint")


@add("measure_scans")
def _(spark, sf):
    """Scans of the relation and bytes of the files behind them, method by method."""

    rows, rule, n = read(spark, sf, "lineitem"), Rule(["l_partkey"], ["l_returnflag"], name="lineitem"), None
    n = rows.count()
    calls = {
        "exact": lambda: exact(rows, rule).first(),
        "two_scan": lambda: two_scan.two_scan(rows, rule, LINE_ID).first(),
        "two_scan, size known": lambda: two_scan.two_scan(rows, rule, LINE_ID, mode="variable", n=n).first(),
        "suffix": lambda: suffix.suffix(rows, rule, LINE_ID, ["l_shipdate"]).first(),
        "suffix, size known": lambda: suffix.suffix(rows, rule, LINE_ID, ["l_shipdate"], mode="variable", n=n).first(),
        "levels": lambda: levels.levels(rows, rule, 0.2, max_levels=20).first(),
        "row_sample": lambda: baselines.row_sample(rows, rule, LINE_ID, 2500).first(),
        "group_sample": lambda: baselines.group_sample(rows, rule, LINE_ID, 2500).first(),
    }
    return spark.createDataFrame([(k, *inspect.scans_run(spark, f)[1:]) for k, f in calls.items()], "method string, scans int, bytes bigint")


_BOUNDS = """
with p as (select distinct l_discount as eps, l_tax as delta from lineitem where l_discount > 0 and l_tax > 0)
select eps, delta, ceil(2 * ln(2 / delta) / (eps * eps))::bigint as t, ceil(0.5 * ln(2 / delta) / (eps * eps))::bigint as t_tight, ceil(4 * ln(2 / delta) / (eps * eps))::bigint as t_variable, ceil(2 * ln(2 / delta) / (eps * eps))::bigint as z,
  ceil(1 / eps)::bigint as counters, ceil(2 * ln(1 / delta) / (eps * eps * eps))::bigint as cells, round(sqrt(2 * ln(2 / delta) / 2500), 9) as eps_2500, round(sqrt(0.5 * ln(2 / delta) / 2500), 9) as eps_2500_tight from p"""
S: dict[str, str] = {"measure_bounds": _BOUNDS}


@add("measure_bounds")
def _(spark, sf):
    """What sizes promise for the errors and failure rates that lineitem's discounts and taxes stand for: sample rows, reservoir rows, counters and cells, and the error that t = 2500 buys."""
    import pandas as pd

    from ..functions import bounds as b

    def run(batches):
        for held in batches:
            rows = [(e, d, b.rows(e, d), b.rows(e, d, True), b.rows(e, d, variable=True), b.reservoir(e, d), b.counters(e), b.sketch(e, d), round(b.eps_for(2500, d), 9), round(b.eps_for(2500, d, True), 9)) for e, d in zip(held["eps"], held["delta"])]
            yield pd.DataFrame(rows, columns=names)

    names = ["eps", "delta", "t", "t_tight", "t_variable", "z", "counters", "cells", "eps_2500", "eps_2500_tight"]
    asked = read(spark, sf, "lineitem").filter("l_discount > 0 and l_tax > 0").select(F.col("l_discount").alias("eps"), F.col("l_tax").alias("delta")).distinct()
    return asked.mapInPandas(run, "eps double, delta double, t long, t_tight long, t_variable long, z long, counters long, cells long, eps_2500 double, eps_2500_tight double")


@add("measure_coverage")
def _(spark, sf):
    """Failures beyond 0.05, bias and improvement over the row sample, over five seeds."""
    o = keep(retail(spark, sf).select(*LINE_ID, "type", "name", "country", "price"))
    rule = Rule(["type", "name", "country"], ["price"], name="price")
    truth = truth_of(o, rule)
    runs = measured(spark, [("retail", k, 300, s, truth, methods(o, rule, LINE_ID, ["l_orderkey"], 300, 20, 300, s)[k]) for s in SEEDS for k in ("two_scan", "row_sample")])
    runs = keep(runs.withColumn("confidence", F.col("estimate")))
    a, c, r = measures.moments(runs), measures.coverage(runs, 0.05).drop("runs"), measures.ratio(runs, "row_sample").select("method", "factor")
    return a.join(c, "method").join(r, "method")


def full(spark: SparkSession, n: int = 1_000_000, budget: int = 1_200_000, seeds=SEEDS) -> DataFrame:
    """The equal-space comparison at the size and over the skews that are reported for it."""
    return averaged(skew(spark, n, tuple(round(0.2 * k, 1) for k in range(1, 10)), 1, budget, seeds))
