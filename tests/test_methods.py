"""Hand cases, closed forms and identities of the methods."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from rulegauge.functions import bounds, measures
from rulegauge.functions import tableau as T
from rulegauge.model import Between, Cmp, Const, IsNull, Like, NotIn, OneOf, Pattern, Rule
from rulegauge.operators import audit, baselines, countmin, exact, inner, levels, spacesaving, suffix, two_scan
from rulegauge.sources import synth

EIGHT = [("a", 1), ("a", 2), ("b", 5), ("a", 1), ("b", 5), ("c", 7), ("c", 8), ("a", 1)]
XY = Rule(["x"], ["y"])


def conf(df):
    r = df.first()
    return r["confidence"]


@pytest.fixture(scope="module")
def eight(spark):
    return spark.createDataFrame([(i, x, y) for i, (x, y) in enumerate(EIGHT)], "pos long, x string, y long")


def test_exact_forms_agree(eight):
    for how in ("hash", "sort", "mode"):
        r = exact.exact(eight, XY, how).first()
        assert (r["keepers"], r["scope_rows"], r["confidence"], r["groups"]) == (6, 8, 0.75, 3)


def test_tableaux(eight):
    some = Rule(["x"], ["y"], [Pattern(x=["a", "c"])])
    r = exact.exact(eight, some).first()
    assert (r["keepers"], r["scope_rows"], r["support"], r["kept_share"]) == (4, 6, 0.75, 0.5)
    asserted = Rule(["x"], ["y"], [Pattern(), Pattern(x="a", y=2)])
    assert conf(exact.exact(eight, asserted)) == 0.5
    clash = Rule(["x"], ["y"], [Pattern(x="a", y=1), Pattern(x="a", y=2)])
    assert exact.exact(eight, clash).first()["keepers"] == 0
    none = exact.exact(eight, Rule(["x"], ["y"], [Pattern(x="z")])).first()
    assert none["confidence"] is None and none["support"] == 0
    ranged = Rule(["x"], ["y"], [Pattern(x="c", y=Cmp("<", 8))])
    assert conf(exact.exact(eight, ranged)) == 0.5


def test_nulls_group_together_and_fail_constants(spark):
    df = spark.createDataFrame([(None, 1), (None, 1), (None, None), ("a", None), ("a", None), ("a", 2)], "x string, y long")
    assert conf(exact.exact(df, XY)) == pytest.approx(4 / 6)
    assert exact.exact(df, Rule(["x"], ["y"], [Pattern(x="a", y=2)])).first()["keepers"] == 1
    assert exact.exact(df, Rule(["x"], ["y"], [Pattern(x=IsNull())])).first()["scope_rows"] == 3
    kept = exact.verdicts(df, XY)
    assert kept.filter("kept").count() == 4


@pytest.mark.parametrize("cell,hits", [(Const(3), 1), (OneOf((1, 3)), 2), (NotIn((1,)), 3), (Cmp(">=", 3), 2), (Between(2, 3), 2), (IsNull(), 1)])
def test_cells(spark, cell, hits):
    df = spark.createDataFrame([(1,), (2,), (3,), (4,), (None,)], "v long")
    assert df.filter(cell.test(F.col("v"))).count() == hits
    assert df.filter(~cell.test(F.col("v"))).count() == 5 - hits


def test_rule_forms(spark):
    rule = Rule(["floor(a / 10) AS g", "b"], ["c"], [Pattern(g=1, c=OneOf((1, 2))), Pattern(b=Like("x%"), c=NotIn((7,)))], "r")
    assert Rule.from_json(rule.to_json()) == rule
    back = T.from_relation(T.to_relation(spark, Rule(["b"], ["c"], [Pattern(b="x"), Pattern()])), ["b"], ["c"], 2)
    assert back.tableau == [Pattern(b="x"), Pattern()]
    assert Rule.parse("type='A', name -> price=50, tax").tableau == [Pattern(type="A", price=50)]
    with pytest.raises(ValueError):
        Rule(["a"], ["b"], [Pattern(z=1)])
    with pytest.raises(ValueError):
        exact.exact(spark.sql("select map('a', 1) as x, 1 as y"), XY)
    merged = T.simplify([Pattern(a=1, b=2), Pattern(a=3, b=2), Pattern(a=1, b=2)], ["a", "b"])
    assert merged == [Pattern(a=[1, 3], b=2)]
    assert T.simplify([Pattern(a=1), Pattern(c=2)], ["a"]) is None


def test_wide_types(spark):
    df = spark.sql("select cast(1.50 as decimal(5,2)) as a, date'2024-01-01' as b, named_struct('u', 1) as c, array(1, 2) as d, case when id % 2 = 0 then 0.0d else -0.0d end as y from range(4)")
    assert conf(exact.exact(df, Rule(["a", "b", "c", "d"], ["y"]))) == 1.0
    nan = spark.sql("select 1 as x, cast('NaN' as double) as y from range(3)")
    assert conf(exact.exact(nan, XY)) == 1.0


@pytest.mark.parametrize("a,b", [(True, True), (True, False), (False, True), (False, False)])
def test_hard_case(spark, a, b):
    assert conf(exact.exact(synth.hard(spark, 64, a, b), XY)) == synth.hard_confidence(64, a, b)


def test_lower_bound_instances(spark):
    a, b = [1, 0, 1, 0], [0, 1, 0, 0]
    assert conf(exact.exact(synth.disjoint(spark, a, b), XY)) == pytest.approx(1 / 3)
    assert conf(exact.exact(synth.disjoint(spark, a, a), XY)) == pytest.approx(2 / 4)
    assert conf(exact.exact(synth.hamming(spark, a, b), XY)) == pytest.approx(1 - 3 / 8)


def test_sampling_everything_is_exact(eight):
    for how in ("reservoir", "exact", "heavy"):
        for mode in ("fixed", "variable"):
            assert conf(two_scan.two_scan(eight, XY, ["pos"], 100, 100, how, mode)) == 0.75
    for z, how in ((None, None), (50, None), (50, "heavy")):
        assert conf(suffix.suffix(eight, XY, ["pos"], ["pos"], 100, z, how)) == 0.75
    assert conf(suffix.suffix_one_pass(eight, XY, ["pos"], 2, 100, 50)) == 0.75
    assert conf(baselines.row_sample(eight, XY, ["pos"], 100)) == 0.75
    assert conf(baselines.group_sample(eight, XY, ["pos"], 10, None, True)) == 0.75
    assert conf(baselines.group_sample(eight, XY, ["pos"], 10, None)) == pytest.approx((0.75 + 1 + 0.5) / 3)


def test_later_tableau_and_consequent(eight):
    held = two_scan.TwoScanSummary.build(eight, ["x"], ["y"], ["pos"], keep_cols=["pos", "y"])
    assert conf(held.estimate(Rule(["x"], ["y"], [Pattern(x=["a", "c"])]))) == pytest.approx(4 / 6)
    assert conf(held.estimate(Rule(["x"], ["pos"]))) == pytest.approx(3 / 8)
    low = held.estimate(Rule(["x"], ["y"], [Pattern(x="zz")])).first()
    assert low["confidence"] == 0 and low["flags"] == ["below_resolution"]
    assert held.t_matching(Rule(["x"], ["y"], [Pattern(x="a")])) == 4
    with pytest.raises(ValueError):
        held.estimate(Rule(["y"], ["x"]))


def test_replacement_keeps_the_number_of_draws(eight):
    held = two_scan.TwoScanSummary.build(eight, ["x"], ["y"], ["pos"], t=6, replacement=True)
    assert held.t == 6


@pytest.mark.parametrize("order", [["pos"], ["y", "pos"]])
def test_suffix_scores_sum_to_keepers(eight, order):
    scored = suffix.suffix_indicator(eight, XY, order)
    assert {r["score"] for r in scored.collect()} <= {0, 1}
    assert scored.agg(F.sum("score")).first()[0] == 6
    asserted = Rule(["x"], ["y"], [Pattern(), Pattern(x="a", y=2)])
    assert suffix.suffix_exact(eight, asserted, order).first()["keepers"] == 4


def test_suffix_scores_by_hand(eight):
    got = [r["score"] for r in suffix.suffix_indicator(eight, XY, ["pos"]).orderBy("ord").collect()]
    assert got == [1, 0, 1, 1, 1, 0, 1, 1]


def test_levels(spark, eight):
    assert levels.rates(0.5)[:4] == [1, 1, 1, 0.5]
    assert levels.shared(0.5) == 2
    assert conf(levels.levels(eight, XY, 0.3, heavy_share=0.0)) == 0.75
    some = spark.range(1, 1000).select(F.col("id").alias("n"), levels.band(F.col("id"), 1000, 1.37).alias("k"))
    for r in some.collect():
        s = r["n"] / 1000
        assert 1.37 / 2 ** (r["k"] + 1) < s <= 1.37 / 2 ** r["k"]
    n = spark.range(20000).select(F.size(levels.assign([F.col("id")], 0.2)).alias("s")).agg(F.avg("s")).first()[0]
    want = 1 + sum(a for a in levels.rates(0.2) if a < 1)  # the shared level and those of a rate below 1
    assert abs(n - want) < 0.05


def test_level_sketch_and_merge(spark):
    df = spark.range(3000).select(F.col("id"), (F.col("id") % 7).alias("x"), F.when(F.col("id") % 10 < 8, 0).otherwise(F.col("id") % 3).alias("y"))
    truth = conf(exact.exact(df, XY))
    for how in ({"freq": "exact"}, {"freq": "sketch"}, {"freq": "sketch", "candidates": 100}):
        assert abs(conf(levels.levels(df, XY, 0.2, max_levels=12, **how)) - truth) < 0.05
    build = lambda d: levels.LevelSummary.build(d, ["x"], ["y"], 0.2, levels=12)
    whole, a, b = build(df), build(df.filter("id < 1000")), build(df.filter("id >= 1000"))
    assert conf(a.merge(b).estimate(XY, fixed=True)) == conf(whole.estimate(XY, fixed=True))
    parts = {r["part"] for r in whole.error_parts(df, XY).collect()}
    assert parts <= {"frequency", "missed", "wrong"}


def test_countmin_never_underestimates(spark):
    df = spark.range(5000).select(F.pmod(F.hash("id"), F.lit(300)).alias("k"))
    depth, width = countmin.shape(0.05, 0.05)
    cells = countmin.build(df, [F.col("k")], depth, width, "s")
    est = countmin.estimate(cells, df.select("k").distinct(), [F.col("k")], depth, width, "s")
    both = est.join(df.groupBy("k").count(), "k")
    assert both.filter("est < count").count() == 0
    assert both.filter(f"est - count > {math.e / width * 5000}").count() <= 0.1 * 300
    total, d, w, _, table = countmin.read_binary(bytes(countmin.binary(df, "k", 0.05, 0.95).first()["sketch"]))
    assert total == 5000 and table.shape == (d, w) and (table.sum(1) == 5000).all()


def test_counters():
    rng = np.random.default_rng(1)
    items = [int(v) for v in rng.zipf(1.5, 4000) % 500]
    a, b = spacesaving.Counters(25), spacesaving.Counters(25)
    for i, v in enumerate(items):
        (a if i % 2 else b).add(v)
    whole = spacesaving.merge(a, b)
    for c, part in ((a, items[1::2]), (whole, items)):
        for v, n in c.count.items():
            assert part.count(v) <= n <= part.count(v) + len(part) / 25 * 2
            assert n - c.error[v] <= part.count(v)


def test_one_group(spark):
    df = spark.range(2000).select("id", F.lit("g").alias("x"), F.when(F.col("id") % 4 < 3, 0).otherwise(F.col("id")).alias("y"))
    rows = {r["how"]: r for r in inner.compare_inner(df, XY, {"x": "g"}, 200).collect()}
    assert rows["exact"]["conf_x"] == 0.75
    assert rows["heavy"]["error"] < 1 / 200 and rows["reservoir"]["error"] < 0.12


def test_bounds():
    assert bounds.rows(0.054325, 0.05) == pytest.approx(2500, abs=2)
    assert bounds.eps_for(2500, 0.05) == pytest.approx(0.0543, abs=1e-3)
    assert bounds.eps_for(2500, 0.05, True) == pytest.approx(0.0272, abs=1e-3)
    assert abs(bounds.two_scan(0.1, 0.1, variable=True)["t"] - 2 * bounds.two_scan(0.1, 0.1)["t"]) <= 1
    assert bounds.counters(0.05) == 20 and bounds.variable_error(0.1, 0.25) == pytest.approx(0.2)
    assert bounds.lower("relative", n=100, passes=2) == 50
    with pytest.raises(ValueError):
        bounds.promise(relative=0.1)
    assert measures.fit_to_budget("two_scan", 1_200_000)["t"] > 1000


def test_orderings(spark):
    """On families with mild skew the two methods are far ahead of the plain samples; plain group means fail as skew grows."""
    df = synth.syn(spark, 20_000, 0.8, 1, 2000).cache()
    truth = conf(exact.exact(df, XY))
    err = lambda d: abs(conf(d) - truth)
    ids = ["gid", "pos"]
    two, suf = err(two_scan.two_scan(df, XY, ids, 1000)), err(suffix.suffix(df, XY, ids, ["pos"], 1000))
    row, grp = err(baselines.row_sample(df, XY, ids, 1000)), err(baselines.group_sample(df, XY, ids, 300))
    assert two < 0.03 and suf < 0.06 and row > 2 * two and grp > 2 * two
    df.unpersist()


def test_over_time_and_patterns(spark, eight):
    line = audit.timeline(eight, XY, F.col("pos") >= 4)
    got = {r["bucket"]: (r["scope_rows"], r["keepers"]) for r in line.collect()}
    assert got == {False: (4, 3), True: (4, 3)}
    assert audit.shift(line, threshold=0.5).filter("alert").count() == 0
    rule = Rule(["x"], ["y"], [Pattern(x="a"), Pattern(x=["a", "c"])])
    local = {r["pattern_id"]: r["confidence"] for r in audit.local_confidence(eight, rule).collect()}
    assert local == {0: 0.75, 1: pytest.approx(4 / 6)}
    assert audit.fail_patterns(eight, rule, 0.7).count() == 1
    cells = audit.cube(eight, ["x"], ["y"])
    assert {(r["x"], r["confidence"]) for r in cells.collect()} == {("a", 0.75), ("b", 1.0), ("c", 0.5), (None, 0.75)}
    found = audit.discover(cells, ["x"], 0.9, 0.2, 8)
    assert found == [Pattern(x="b")]


def test_empty_relation(spark):
    df = spark.createDataFrame([], "pos long, x string, y long")
    assert exact.exact(df, XY).first()["confidence"] is None
    assert two_scan.two_scan(df, XY, ["pos"]).first()["flags"] == ["empty_scope"]
    assert suffix.suffix(df, XY, ["pos"], ["pos"]).first()["confidence"] is None
    assert baselines.row_sample(df, XY, ["pos"], 5).first()["confidence"] is None
    assert levels.levels(df, XY).first()["confidence"] is None
