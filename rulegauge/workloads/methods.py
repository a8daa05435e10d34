"""Queries of the methods, with the same computation as SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import tableau as T
from ..functions.hashing import portable, unit
from ..model import Cmp, NotIn, Pattern, Rule
from ..operators import audit, baselines, countmin, exact, inner, levels, suffix, two_scan
from ..plans.sqlface import exact_sql
from ..sources import synth, views
from ..sources.tables import read
from ..sources.views import LINE_ID, retail, retail_rule, web, web_rule

Q: dict = {}
S: dict[str, str] = {}


def add(name: str, sql: str | None = None):
    def put(fn):
        Q[name] = fn
        if sql:
            S[name] = sql
        return fn

    return put


def H(tag, *cols) -> str:
    return f"('0x' || substr(md5(concat_ws('|', '{tag}', {', '.join(cols)})), 1, 15))::bigint"


LINE = ", ".join(LINE_ID)
RETAIL = f"""
select {LINE}, type, name, country, n_regionkey, l_returnflag, l_shipdate,
  cast(100 + g % 900 + case when h % 1000 < 92 then 1 + (h // 1000) % 997 else 0 end as bigint) as price,
  cast((g // 1000) % 9 as bigint) as tax,
  cast(1 + g % 5000 + case when h % 1000 < 92 then 1 + (h // 1000000) % 997 else 0 end as bigint) as itemid
from (select lineitem.*, p_type as type, p_name as name, n_name as country, n_regionkey, {H("e", *LINE_ID)} as h, {H("c", "p_type", "p_name", "n_name")} as g
  from lineitem join part on l_partkey = p_partkey join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey)"""
WEB = f"""
select event_id, ts, event_type, user_id, obj, day, hour,
  cast(1000 + {H("s", "obj", "day")} % 50000 + case when e % 1000 < 120 then 1 + (e // 1000) % 997 else 0 end as bigint) as size
from (select *, least(10000, floor(pow(cast(1 + {H("z", "event_id")} % 1000000000 as double) / 1e9, -1.25)))::bigint as obj,
  day(ts)::int as day, hour(ts)::int as hour, {H("e", "event_id")} as e from events)"""
ORDERS_RULE = Rule(["o_custkey"], ["o_orderpriority"], name="orders")


def brief(df: DataFrame, *more) -> DataFrame:
    """The columns that both engines give exactly."""
    return df.select("n", F.col("scope_rows").cast("bigint").alias("scope_rows"), "groups", F.col("keepers").cast("bigint").alias("keepers"), F.round("confidence", 6).alias("confidence"), *more)


def est(df: DataFrame) -> DataFrame:
    return df.select("sampled", "groups", F.round("confidence", 6).alias("confidence"))


# --- exact evaluation -------------------------------------------------------


def _exact(name, source, rule, sql_source, strategy="hash"):
    Q[name] = lambda spark, sf, s=source, r=rule, k=strategy: brief(exact.exact(s(spark, sf), r, k))
    S[name] = exact_sql(sql_source, rule)


for _k in ("all", "economy", "third", "narrow"):
    _exact(f"exact_retail_{_k}", retail, retail_rule(_k), RETAIL)
_exact("exact_web_day", web, web_rule(15), WEB)
_exact("exact_web_month", web, web_rule(), WEB)
_exact("exact_sort", retail, retail_rule("third"), RETAIL, "sort")
_exact("exact_mode", web, Rule(["obj", "day"], ["event_type"], name="web_type"), WEB, "mode")
_exact("exact_orders", lambda s, d: read(s, d, "orders"), ORDERS_RULE, "select * from orders")
_exact("exact_lineitem_key", lambda s, d: read(s, d, "lineitem"), Rule(["l_orderkey", "l_linenumber"], ["l_partkey"]), "select * from lineitem")
_exact("exact_shipdate_status", lambda s, d: read(s, d, "lineitem"), Rule(["l_shipdate"], ["l_linestatus"]), "select * from lineitem")
_exact("exact_events_type", lambda s, d: read(s, d, "events").withColumns({"day": F.day("ts"), "hour": F.hour("ts")}), Rule(["user_id", "day", "hour"], ["event_type"]), "select *, day(ts)::int as day, hour(ts)::int as hour from events")
_exact("exact_part_key", lambda s, d: read(s, d, "part"), Rule(["p_partkey"], ["p_retailprice", "p_brand", "p_size"]), "select * from part")
_exact("exact_supplier_nation", lambda s, d: read(s, d, "lineitem").join(read(s, d, "supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(read(s, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey")), Rule(["s_suppkey"], ["n_name"]), "select * from lineitem join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey")
_exact("exact_documents_source", lambda s, d: read(s, d, "documents"), Rule(["text"], ["source"]), "select * from documents")
_exact("exact_quality_by_source", lambda s, d: read(s, d, "documents").join(read(s, d, "labels"), "doc_id"), Rule(["source", "lang"], ["quality"]), "select * from documents join labels using (doc_id)")
_exact("exact_conversation_roles", lambda s, d: read(s, d, "conversations"), Rule(["turn"], ["role"]), "select * from conversations")
_exact("exact_returnflag_rivals", retail, Rule(["type", "name", "country"], ["l_returnflag"], name="rivals"), RETAIL)

#: Overlapping patterns with asserted constants and ranges.
ASSERTED = Rule(
    ["type", "name", "country"], ["price", "tax"],
    [Pattern(), Pattern(type="ECONOMY", price=Cmp("<", 500)), Pattern(country="NATION_3", tax=4), Pattern(country="NATION_4", tax=NotIn((0, 1)))],
    "asserted",
)
_exact("exact_asserted", retail, ASSERTED, RETAIL)
#: Derived attributes on both sides, patterns by group.
GROUPED = Rule(
    ["width_bucket(p_size, 0, 50, 5) AS size_grp", "p_type", "p_brand"], ["floor(p_retailprice / 500) AS price_grp"],
    [Pattern(p_type="ECONOMY"), Pattern(p_type="STANDARD", size_grp=[1, 2])], "grouped",
)
Q["exact_derived_groups"] = lambda spark, sf: brief(exact.exact(read(spark, sf, "part"), GROUPED))
S["exact_derived_groups"] = exact_sql(
    "select *, case when p_size < 0 then 0 when p_size >= 50 then 6 else floor(p_size / 10.0)::int + 1 end as size_grp, floor(p_retailprice / 500)::bigint as price_grp from part",
    Rule(["size_grp", "p_type", "p_brand"], ["price_grp"], [Pattern(p_type="ECONOMY"), Pattern(p_type="STANDARD", size_grp=[1, 2])]),
)


@add("fd_violations", "select l_orderkey, l_linenumber, count(distinct l_partkey) as n_y from lineitem group by all having count(distinct l_partkey) > 1")
def _(spark, sf):
    return exact.fd_violations(read(spark, sf, "lineitem"), ["l_orderkey", "l_linenumber"], ["l_partkey"]).select("x.l_orderkey", "x.l_linenumber", "n_y")


@add("rule_holds", f"""
with t as (select type, name, country, price, tax, count(*) as n, (not (type = 'ECONOMY') or price < 500) and (not (country = 'NATION_3') or tax = 4) and (not (country = 'NATION_4') or tax not in (0, 1)) as ok
  from ({RETAIL}) group by all),
g as (select type, name, country, count(*) as n_y, sum(case when ok then 0 else n end) as bad from t group by all)
select count(*) filter (n_y > 1) as bad_groups, sum(bad)::bigint as bad_rows, count(*) filter (n_y > 1) = 0 and sum(bad) = 0 as holds from g""")
def _(spark, sf):
    return exact.rule_holds(retail(spark, sf), ASSERTED)


@add("pattern_matches", f"select count(*) filter (type = 'ECONOMY' or type = 'STANDARD') as in_scope, count(*) filter (true) as matched from ({RETAIL})")
def _(spark, sf):
    return retail(spark, sf).agg(F.count_if(T.scope(retail_rule("third"))).alias("in_scope"), F.count_if(T.matches(ASSERTED)).alias("matched"))


@add("scope_rows", f"select count(*) as n, sum(price)::bigint as price from ({RETAIL}) where type = 'ECONOMY' and country in ('NATION_1', 'NATION_2')")
def _(spark, sf):
    return exact.in_scope(retail(spark, sf), retail_rule("narrow")).agg(F.count("*").alias("n"), F.sum("price").alias("price"))


@add("admissible_rows", f"""
select (not (type = 'ECONOMY') or price < 500) and (not (country = 'NATION_3') or tax = 4) and (not (country = 'NATION_4') or tax not in (0, 1)) as ok, count(*) as n from ({RETAIL}) group by 1""")
def _(spark, sf):
    return retail(spark, sf).groupBy(T.admissible(ASSERTED).alias("ok")).agg(F.count("*").alias("n"))


@add("support", f"select count(*) as n, count(*) filter (type in ('ECONOMY', 'STANDARD')) as scope_rows, round(count(*) filter (type in ('ECONOMY', 'STANDARD')) / count(*), 6) as support from ({RETAIL})")
def _(spark, sf):
    return exact.support(retail(spark, sf), retail_rule("third")).withColumn("support", F.round("support", 6))


@add("group_stats", "with t as (select o_custkey, o_orderpriority, count(*) as n from orders group by all) select o_custkey, sum(n)::bigint as n_x, max(n) as kept, round(max(n) / sum(n), 6) as conf_x from t group by o_custkey")
def _(spark, sf):
    return exact.group_stats(read(spark, sf, "orders"), ORDERS_RULE).select("x.o_custkey", "n_x", "kept", F.round("conf_x", 6).alias("conf_x"))


@add("verdicts", """
with t as (select o_custkey, o_orderpriority, count(*) as n from orders group by all),
w as (select *, row_number() over (partition by o_custkey order by n desc, o_orderpriority) as k from t)
select o_orderkey, k = 1 as kept from orders join w using (o_custkey, o_orderpriority)""")
def _(spark, sf):
    return exact.verdicts(read(spark, sf, "orders"), ORDERS_RULE).select("o_orderkey", "kept")


# --- one group ---------------------------------------------------------------

WEB_TYPE = Rule(["obj", "day"], ["event_type"], name="web_type")


@add("group_exact", f"with t as (select event_type, count(*) as n from ({WEB}) where obj = 1 and day = 3 group by 1) select sum(n)::bigint as n_seen, max(n) as top, round(max(n) / sum(n), 6) as conf_x from t")
def _(spark, sf):
    return inner.group_conf(web(spark, sf), WEB_TYPE, {"obj": 1, "day": 3}).withColumn("conf_x", F.round("conf_x", 6))


@add("group_reservoir", f"""
with s as (select * from ({WEB}) where obj = 1 and day = 3 order by {H(8, "event_id")}, event_id limit 40),
t as (select event_type, count(*) as n from s group by 1) select sum(n)::bigint as n_seen, max(n) as top, round(max(n) / sum(n), 6) as conf_x from t""")
def _(spark, sf):
    from ..functions.hashing import Priority

    return inner.group_conf(web(spark, sf), WEB_TYPE, {"obj": 1, "day": 3}, "reservoir", 40, family=Priority(["event_id"], "portable")).withColumn("conf_x", F.round("conf_x", 6))


@add("group_heavy", f"with t as (select size, count(*) as n from ({WEB}) where obj = 1 and day = 3 group by 1) select sum(n)::bigint as n_seen, true as never_over, true as off_by_less from t")
def _(spark, sf):
    """Counters promise a count at most n / capacity under the exact one and never over it."""
    rows, x = web(spark, sf), {"obj": 1, "day": 3}
    top = inner.group_conf(rows, web_rule(), x, "exact").select(F.col("top").alias("exact"))
    both = inner.group_conf(rows, web_rule(), x, "heavy", 20).crossJoin(top)  # two single rows
    return both.select("n_seen", (F.col("top") <= F.col("exact")).alias("never_over"), (F.col("exact") - F.col("top") <= F.col("n_seen") / 20).alias("off_by_less"))


@add("group_compare", f"""
with n as (select count(*) as n from ({WEB}) where obj = 1 and day = 3)
select 'exact' as how, n as n_seen, true as within from n union all select 'reservoir', least(20, n), true from n union all select 'heavy', n, true from n""")
def _(spark, sf):
    """Counters are off by less than 1 / 20; a reservoir of 20 rows by no more than its own spread allows."""
    both = inner.compare_inner(web(spark, sf), WEB_TYPE, {"obj": 1, "day": 3}, 20)
    most = F.when(F.col("how") == "exact", 0.0).when(F.col("how") == "heavy", 1 / 20).otherwise(0.45)
    return both.select("how", F.col("n_seen").cast("bigint").alias("n_seen"), (F.col("error") <= most).alias("within"))


# --- two scans ----------------------------------------------------------------


def two_scan_sql(source: str, where: str, later: str, x: list[str], y: list[str], ids: list[str], t=2500, z: int | None = 20, ok: str = "true") -> str:
    """Both scans and the weighted mean; ``where`` before sampling, ``later`` on sampled groups."""
    xs, ys, on = ", ".join(x), ", ".join(y), " and ".join(f"r.{c} is not distinct from k.{c}" for c in x)
    id_list = ", ".join(ids)
    watch = f"select r.*, row_number() over (partition by {', '.join('r.' + c for c in x)} order by {H(8, *('r.' + i for i in ids))}, {', '.join('r.' + i for i in ids)}) as place from rel r join keys k on {on}"
    return f"""
with rel as (select * from ({source}) where {where}),
sample as (select {xs} from rel order by {H(7, *ids)}, {id_list} limit {t}),
keys as (select {xs}, count(*) as w from sample group by {xs}),
watched as (select * from ({watch}) {"" if z is None else f"where place <= {z}"}),
tuples as (select {xs}, {ys}, count(*) as n from watched group by {xs}, {ys}),
tops as (select {xs}, sum(n) as n_seen, coalesce(max(case when {ok} then n end), 0) as top from tuples group by {xs})
select cast(coalesce(sum(w), 0) as bigint) as sampled, count(*) as groups, round(sum(w * (cast(top as double) / cast(n_seen as double))) / sum(w), 6) as confidence
from tops r join keys k on {on} where {later.replace("type", "r.type").replace("country", "r.country")}"""


RX, RY = views.RETAIL_X, views.RETAIL_Y
_ALL, _ECO, _THIRD = "true", "type = 'ECONOMY'", "type in ('ECONOMY', 'STANDARD')"


def _two_scan(name, kind, where, later, mode, rule=None, ok="true", z: int | None = 20, y=None, **how):
    rule = rule or retail_rule(kind)
    Q[name] = lambda spark, sf, r=rule, m=mode, h=how: est(two_scan.two_scan(retail(spark, sf), r, LINE_ID, mode=m, kind="portable", **h))
    S[name] = two_scan_sql(RETAIL, where, later, RX, y or RY, LINE_ID, z=z, ok=ok)


_two_scan("two_scan_fixed_all", "all", _ALL, _ALL, "fixed")
_two_scan("two_scan_fixed_economy", "economy", _ECO, _ALL, "fixed")
_two_scan("two_scan_fixed_third", "third", _THIRD, _ALL, "fixed")
_two_scan("two_scan_variable_third", "third", _ALL, _THIRD, "variable")
_two_scan("two_scan_variable_narrow", "narrow", _ALL, "type = 'ECONOMY' and country in ('NATION_1', 'NATION_2')", "variable")
_two_scan("two_scan_exact_counts", "third", _THIRD, _ALL, "fixed", z=None, inner="exact")
_OK = "(not (type = 'ECONOMY') or price < 500) and (not (country = 'NATION_3') or tax = 4) and (not (country = 'NATION_4') or tax not in (0, 1))"
_two_scan("two_scan_asserted", "", _ALL, _ALL, "variable", rule=ASSERTED, ok=_OK, y=["price", "tax"])


@add("two_scan_heavy", f"with s as (select {', '.join(RX)} from ({RETAIL}) where {_THIRD} order by {H(7, *LINE_ID)}, {LINE} limit 2500) select (select count(*) from s) as sampled, (select count(*) from (select distinct * from s)) as groups, true as within_counters")
def _(spark, sf):
    """Against exact counts of the same groups: counters read low, by at most 1 / capacity."""
    rows, rule = retail(spark, sf), retail_rule("third")
    a = two_scan.two_scan(rows, rule, LINE_ID, inner="heavy", kind="portable")
    b = two_scan.two_scan(rows, rule, LINE_ID, inner="exact", kind="portable").select(F.col("confidence").alias("exact"))
    ok = (F.col("confidence") <= F.col("exact") + 1e-9) & (F.col("confidence") >= F.col("exact") - 1 / 20)
    return a.crossJoin(b).select("sampled", "groups", ok.alias("within_counters"))  # two single rows


@add("two_scan_replacement")
def _(spark, sf):
    return two_scan.two_scan(retail(spark, sf), retail_rule("all"), LINE_ID, replacement=True)


@add("two_scan_late_consequent", two_scan_sql(RETAIL, "true", _THIRD, RX, ["l_returnflag"], LINE_ID))
def _(spark, sf):
    held = two_scan.TwoScanSummary.build(retail(spark, sf), RX, RY, LINE_ID, kind="portable", keep_cols=["l_returnflag"])
    rule = Rule(RX, ["l_returnflag"], [Pattern(type="ECONOMY"), Pattern(type="STANDARD")], "late")
    return est(held.estimate(rule))


@add("two_scan_sample_support", f"""
with s as (select type from ({RETAIL}) order by {H(7, *LINE_ID)}, {LINE} limit 2500)
select count(*) as t, count(*) filter ({_THIRD}) as hits, round(count(*) filter ({_THIRD}) / count(*), 6) as support from s""")
def _(spark, sf):
    held = two_scan.TwoScanSummary.build(retail(spark, sf), RX, RY, LINE_ID, z=1, kind="portable")
    return two_scan.sample_support(held, retail_rule("third")).withColumn("support", F.round("support", 6))


_MANY = [retail_rule(k) for k in ("all", "economy", "third")]


@add("two_scan_many_rules", " union all ".join(f"select '{r.name}' as rule_id, * from ({two_scan_sql(RETAIL, 'true', w, RX, RY, LINE_ID)})" for r, w in zip(_MANY, (_ALL, _ECO, _THIRD))))
def _(spark, sf):
    held = two_scan.TwoScanSummary.build(retail(spark, sf), RX, RY, LINE_ID, kind="portable")
    return two_scan.estimate_many(held, _MANY).select("rule_id", "sampled", "groups", F.round("confidence", 6).alias("confidence"))


@add("two_scan_summary_roundtrip", two_scan_sql(RETAIL, "true", _ECO, RX, RY, LINE_ID))
def _(spark, sf):
    from ..plans.store import shared_dir

    held = two_scan.TwoScanSummary.build(retail(spark, sf), RX, RY, LINE_ID, kind="portable")
    path = shared_dir(spark)
    held.save(path)
    return est(two_scan.TwoScanSummary.load(spark, path).estimate(retail_rule("economy")))


# --- suffixes -----------------------------------------------------------------

INDICATOR = """
with c as (select *, count(*) over (partition by o_custkey, o_orderpriority order by o_orderkey desc rows unbounded preceding) as c from orders),
m as (select *, max(c) over (partition by o_custkey order by o_orderkey desc rows unbounded preceding) as m from c),
scored as (select o_orderkey, o_custkey, (m - coalesce(lag(m) over (partition by o_custkey order by o_orderkey desc), 0))::int as score from m)"""


@add("suffix_indicator", INDICATOR + " select o_orderkey, score from scored")
def _(spark, sf):
    return suffix.suffix_indicator(read(spark, sf, "orders"), ORDERS_RULE, ["o_orderkey"]).select("ord.o_orderkey", "score")


@add("suffix_exact", INDICATOR + " select count(*) as scope_rows, sum(score)::bigint as keepers, round(sum(score) / count(*), 6) as confidence from scored")
def _(spark, sf):
    return brief(suffix.suffix_exact(read(spark, sf, "orders"), ORDERS_RULE, ["o_orderkey"])).select("scope_rows", "keepers", "confidence")


def _suffix_est(df):
    # without a sampled row in scope the mean of SQL is null
    return df.select("sampled", F.when(F.col("sampled") > 0, F.round("confidence", 6)).alias("confidence"))


@add("suffix_counts_fixed", INDICATOR + f" select count(*) as sampled, round(sum(score) / count(*), 6) as confidence from (select * from scored order by {H(7, 'o_orderkey')}, o_orderkey limit 1000)")
def _(spark, sf):
    return _suffix_est(suffix.suffix(read(spark, sf, "orders"), ORDERS_RULE, ["o_orderkey"], ["o_orderkey"], 1000, None, kind="portable"))


@add("suffix_counts_variable", INDICATOR + f" select count(*) as sampled, round(sum(score) / count(*), 6) as confidence from (select * from scored order by {H(7, 'o_orderkey')}, o_orderkey limit 1000) where o_custkey < 500")
def _(spark, sf):
    rule = Rule(["o_custkey"], ["o_orderpriority"], [Pattern(o_custkey=Cmp("<", 500))])
    return _suffix_est(suffix.suffix(read(spark, sf, "orders"), rule, ["o_orderkey"], ["o_orderkey"], 1000, None, mode="variable", kind="portable"))


@add("suffix_asserted", """
with c as (select *, case when o_orderpriority <> '1-URGENT' then count(*) over (partition by o_custkey, o_orderpriority order by o_orderkey desc rows unbounded preceding) else 0 end as c from orders),
m as (select *, max(c) over (partition by o_custkey order by o_orderkey desc rows unbounded preceding) as m from c)
select sum(m)::bigint as keepers from (select max(m) as m from m group by o_custkey)""")
def _(spark, sf):
    rule = Rule(["o_custkey"], ["o_orderpriority"], [Pattern(o_orderpriority=Cmp("<>", "1-URGENT"))])
    return suffix.suffix_exact(read(spark, sf, "orders"), rule, ["o_orderkey"]).select(F.col("keepers").cast("bigint").alias("keepers"))


def _suffix_reservoir_sql(source: str, where: str, x: list[str], y: list[str], ids: list[str], order: list[str], t=2500, z=20) -> str:
    """Every sampled row against the z rows of least priority among it and the rows after it in its group."""
    same = " and ".join(f"r.{c} is not distinct from s.{c}" for c in x)
    after = lambda p: "(" + ", ".join(f"{p}.{c}" for c in [*order, *ids]) + ")"
    own = " and ".join(f"{c} is not distinct from s_{c}" for c in y)
    return f"""
with rel as (select *, {H(8, *ids)} as prio from ({source}) where {where}),
sample as (select row_number() over () as i, * from (select * from rel order by {H(7, *ids)}, {", ".join(ids)} limit {t})),
held as (select s.i, {", ".join(f"s.{c} as s_{c}, r.{c}" for c in y)} from sample s join rel r on {same} and {after('r')} >= {after('s')} qualify row_number() over (partition by s.i order by r.prio) <= {z}),
counted as (select i, {", ".join(f"s_{c}, {c}" for c in y)}, count(*) as n from held group by all),
scored as (select i, coalesce(max(n) filter ({own}), 0) > coalesce(max(n) filter (not ({own})), 0) as hit from counted group by i)
select count(*) as sampled, round(count(*) filter (hit) / count(*), 6) as confidence from scored"""


@add("suffix_reservoir", _suffix_reservoir_sql(RETAIL, "true", RX, RY, LINE_ID, ["l_shipdate"]))
def _(spark, sf):
    return _suffix_est(suffix.suffix(retail(spark, sf), retail_rule("all"), LINE_ID, ["l_shipdate"], kind="portable"))


@add("suffix_reservoir_economy", _suffix_reservoir_sql(RETAIL, _ECO, RX, RY, LINE_ID, ["l_shipdate"]))
def _(spark, sf):
    return _suffix_est(suffix.suffix(retail(spark, sf), retail_rule("economy"), LINE_ID, ["l_shipdate"], kind="portable"))


@add("suffix_reservoir_variable", _suffix_reservoir_sql(RETAIL, "true", RX, RY, LINE_ID, ["l_shipdate"]).replace("qualify row", f"where s.{_ECO} qualify row"))
def _(spark, sf):
    return _suffix_est(suffix.suffix(retail(spark, sf), retail_rule("economy"), LINE_ID, ["l_shipdate"], mode="variable", kind="portable"))


@add("suffix_heavy")
def _(spark, sf):
    return suffix.suffix(retail(spark, sf), retail_rule("third"), LINE_ID, ["l_shipdate"], inner="heavy")


@add("suffix_heavy_orders", INDICATOR + f" select count(*) as sampled, round(sum(score) / count(*), 6) as confidence from (select * from scored order by {H(7, 'o_orderkey')}, o_orderkey limit 1000)")
def _(spark, sf):
    """More counters than consequents: they count exactly."""
    return _suffix_est(suffix.suffix(read(spark, sf, "orders"), ORDERS_RULE, ["o_orderkey"], ["o_orderkey"], 1000, 50, inner="heavy", kind="portable"))


@add("suffix_one_pass_whole", INDICATOR + " select count(*) as scope_rows, sum(score)::bigint as keepers, round(sum(score) / count(*), 6) as confidence from scored")
def _(spark, sf):
    """Samples and reservoirs that hold everything: the one pass then gives the exact confidence."""
    out = suffix.suffix_one_pass(read(spark, sf, "orders"), ORDERS_RULE, ["o_orderkey"], t=10_000_000, z=10_000)
    return brief(out).select("scope_rows", "keepers", "confidence")


@add("suffix_one_pass")
def _(spark, sf):
    return suffix.suffix_one_pass(read(spark, sf, "orders"), ORDERS_RULE, ["o_orderkey"])


# --- levels --------------------------------------------------------------------

EPS = 0.2
_TOP, _RATES = levels.shared(EPS), levels.rates(EPS)
_LAST = 14
_GROUP, _PAIR = EPS**2 / 2, EPS * (EPS**2 / 2)


def _level_rows(member) -> str:
    """The relation's rows by level, the frequencies of pairs and groups, and the heavy ones; ``member(k)`` tells the rows of level k."""
    return f"""
rel as (select * from ({WEB})),
lv as (select -1 as level, * from rel {" ".join(f"union all select {k}, * from rel where {member(k)} <= {_RATES[k]!r}" for k in range(_TOP + 1, _LAST + 1))}),
tuples as (select level, obj, day, size, count(*) as n_xy from lv group by all),
freq as (select *, sum(n_xy) over (partition by level, obj, day) as n_x from tuples),
totals as (select level, count(*) as rows from lv group by level),
heavy as (select f.* from freq f join totals t using (level) where n_x >= {_GROUP!r} * rows and n_xy >= {_PAIR!r} * rows)"""


def _own_hash(k: int) -> str:
    return f"cast({H(f'5/{k}', 'obj', 'day')} as double) / 1152921504606846976.0"


LEVEL_ROWS = _level_rows(lambda k: f"cast({H(5, 'obj', 'day')} as double) / 1152921504606846976.0")


def _found_sql(r: float, where: str = "true") -> str:
    """obj, day, k, rate, kept of the groups that the bands pick for one shift."""
    bands = " ".join(f"when n_x > {r / 2 ** (k + 1)!r} * n then {k}" for k in range(_LAST + 1))
    rate = " ".join(f"when {k} then {_RATES[k]!r}" for k in range(_LAST + 1))
    return f"""(select obj, day, k, case k {rate} end as rate, max(n_xy) as kept
  from (select *, case {bands} else {_LAST} end as k from (select heavy.*, (select count(*) from rel) as n from heavy where {where}))
  where level = case when k <= {_TOP} then -1 else k end group by obj, day, k)"""


def _kept_sql(r: float, where: str = "true") -> str:
    return f"(select coalesce(sum(kept / rate), 0) as kept, count(*) as groups from {_found_sql(r, where)})"


_R = levels.shifts(1, 3)[0]
_R3 = levels.shifts(3, 3)
_LEVELS_EST = f"select groups, round(kept, 3) as keepers, round(least(1, kept / (select count(*) from rel)), 6) as confidence from {_kept_sql(_R)}"


@add("levels_rates", f"with {LEVEL_ROWS} select level, rows from totals")
def _(spark, sf):
    rows = web(spark, sf)
    return rows.select(F.explode(levels.assign([F.col("obj"), F.col("day")], EPS, _LAST, kind="portable")).alias("level")).groupBy("level").agg(F.count("*").alias("rows"))


def _levels(spark, sf, freq="exact", **how):
    return levels.levels(web(spark, sf), web_rule(), EPS, kind="portable", max_levels=_LAST, freq=freq, **how)


def _levels_est(df: DataFrame) -> DataFrame:
    return df.select("groups", F.round("keepers", 3).alias("keepers"), F.round("confidence", 6).alias("confidence"))


@add("levels_fixed", f"with {LEVEL_ROWS} {_LEVELS_EST}")
def _(spark, sf):
    return _levels_est(_levels(spark, sf))


@add("levels_median", f"with {LEVEL_ROWS} select round(least(1, median(kept) / (select count(*) from rel)), 6) as confidence from ({' union all '.join('select kept from ' + _kept_sql(r) for r in _R3)})")
def _(spark, sf):
    return _levels(spark, sf, repeats=3).select(F.round("confidence", 6).alias("confidence"))


@add("levels_heavy", f"with {LEVEL_ROWS} select level, obj, day, size, n_xy, n_x::bigint as n_x from heavy")
def _(spark, sf):
    held = levels.LevelSummary.build(web(spark, sf), ["obj", "day"], ["size"], EPS, freq="exact", kind="portable", levels=_LAST)
    return held.heavy().select("level", "x.obj", "x.day", "y.size", "n_xy", "n_x")


@add("levels_merge", f"with {LEVEL_ROWS} select round(least(1, kept / (select count(*) from rel)), 6) as confidence from {_kept_sql(_R)}")
def _(spark, sf):
    rows = web(spark, sf)
    a, b = (levels.LevelSummary.build(rows.filter(f"day {op} 15"), ["obj", "day"], ["size"], EPS, freq="exact", kind="portable", levels=_LAST) for op in ("<=", ">"))
    return a.merge(b).estimate(web_rule(), fixed=True).select(F.round("confidence", 6).alias("confidence"))


_LATER = Rule(["obj", "day"], ["size"], [Pattern(day=Cmp("<", 11))], "web_first_days")


@add("levels_variable", f"""
with {LEVEL_ROWS}, s as (select day from rel order by {H(7, 'event_id')}, event_id limit 2500), c as (select count(*) filter (day < 11) * ((select count(*) from rel) / count(*)) as scope from s)
select groups, round(scope, 3) as scope_rows, round(kept, 3) as keepers, round(least(1, kept / scope), 6) as confidence from {_kept_sql(_R, 'day < 11')}, c""")
def _(spark, sf):
    out = levels.levels(web(spark, sf), _LATER, EPS, mode="variable", kind="portable", max_levels=_LAST, freq="exact", id_cols=["event_id"])
    return out.select("groups", F.round("scope_rows", 3).alias("scope_rows"), F.round("keepers", 3).alias("keepers"), F.round("confidence", 6).alias("confidence"))


@add("levels_independent_hashes", f"with {_level_rows(_own_hash)} {_LEVELS_EST}")
def _(spark, sf):
    return _levels_est(_levels(spark, sf, nested=False))


def _sketched_sql() -> str:
    """LEVEL_ROWS with frequencies read off Count-Min cells, for the keys that reach half of a heavy pair's share."""
    depth, width = countmin.shape(EPS**3 / 2, 0.1)
    base = LEVEL_ROWS[: LEVEL_ROWS.index("freq as")] + LEVEL_ROWS[LEVEL_ROWS.index("totals as") : LEVEL_ROWS.index(",\nheavy as")]

    def est(name: str, seed: str, cols: str, key: list[str]) -> str:
        at = lambda d: f"({H(f'{seed}/{d}', *key)} % {width})::int"
        cells = " union all ".join(f"select level, {d} as d, {at(d)} as b, count(*) as cnt from lv group by all" for d in range(depth))
        hit = " union all ".join(f"select k.*, cnt from (select distinct level, {cols} from keys) k join {name}_cells c on k.level = c.level and c.d = {d} and c.b = {at(d).replace('level', 'k.level')}" for d in range(depth))
        return f"{name}_cells as ({cells}), {name} as (select level, {cols}, min(cnt) as est from ({hit}) group by all)"

    return f"""{base},
keys as (select level, obj, day, size from tuples join totals using (level) where n_xy >= {EPS**3 / 4!r} * rows),
{est('ex', 'x5', 'obj, day', ['level', 'obj', 'day'])}, {est('exy', 'xy5', 'obj, day, size', ['level', 'obj', 'day', 'size'])},
heavy as (select level, obj, day, size, exy.est as n_xy, ex.est as n_x from exy join ex using (level, obj, day) join totals using (level) where ex.est >= {_GROUP!r} * rows and exy.est >= {_PAIR!r} * rows)"""


@add("levels_sketch", f"with {_sketched_sql()} {_LEVELS_EST}")
def _(spark, sf):
    return _levels_est(_levels(spark, sf, freq="sketch", keys="counted"))


@add("levels_sketch_keys", f"with {_sketched_sql()} select level, obj, day, size, n_xy, n_x from heavy")
def _(spark, sf):
    held = levels.LevelSummary.build(web(spark, sf), ["obj", "day"], ["size"], EPS, kind="portable", levels=_LAST, keys="counted")
    return held.heavy().select("level", "x.obj", "x.day", "y.size", "n_xy", "n_x")


@add("levels_sketch_candidates", f"with {_sketched_sql()} {_LEVELS_EST}")
def _(spark, sf):
    # bounded counters; at these sizes they hold every heavy pair, so the estimate is that of counted keys
    return _levels_est(_levels(spark, sf, freq="sketch", keys="frequent"))


_BAND = "case " + " ".join(f"when n_x > {1.5 / 2 ** (k + 1)!r} * n then {k}" for k in range(_LAST + 1)) + f" else {_LAST} end"


@add("levels_error_parts", f"""
with {LEVEL_ROWS}, t0 as (select obj, day, size, count(*) as n from rel group by all), t1 as (select obj, day, sum(n) as n_x, max(n) as kept, (select count(*) from rel) as n from t0 group by obj, day),
truth as (select *, {_BAND} as true_k from t1), found as (select * from {_found_sql(1.5)}),
b as (select case when f.k is null then 'missed' when t.true_k is null or t.true_k <> f.k then 'wrong' else 'frequency' end as part, coalesce(f.kept / f.rate, 0) as got, t.kept as kept, f.rate as rate
  from truth t full outer join found f on t.obj = f.obj and t.day = f.day)
select part, count(*) as groups, round(sum(abs(got - case part when 'frequency' then kept / rate when 'missed' then kept else 0 end)), 3) as amount from b group by part""")
def _(spark, sf):
    rows = web(spark, sf)
    held = levels.LevelSummary.build(rows, ["obj", "day"], ["size"], EPS, freq="exact", kind="portable", levels=_LAST)
    return held.error_parts(rows, web_rule()).withColumn("amount", F.round("amount", 3))


_CELLS = "with e as (select * from events), " + "cells as (" + " union all ".join(f"select {d} as depth, ({H(f'cm/{d}', 'user_id')} % 64)::int as bucket, count(*) as cnt from e group by 2" for d in range(3)) + ")"


@add("countmin_cells", _CELLS + " select depth, bucket, cnt from cells")
def _(spark, sf):
    return countmin.build(read(spark, sf, "events"), [F.col("user_id")], 3, 64, "cm", "portable")


@add("countmin_estimate", _CELLS + ", keys as (select distinct user_id from e), " + "hit as (" + " union all ".join(f"select user_id, cnt from keys join cells on depth = {d} and bucket = ({H(f'cm/{d}', 'user_id')} % 64)::int" for d in range(3)) + ") select user_id, min(cnt) as est from hit group by user_id")
def _(spark, sf):
    rows = read(spark, sf, "events")
    cells = countmin.build(rows, [F.col("user_id")], 3, 64, "cm", "portable")
    return countmin.estimate(cells, rows.select("user_id").distinct(), [F.col("user_id")], 3, 64, "cm", "portable")


@add("countmin_merge", _CELLS + " select depth, bucket, cnt from cells")
def _(spark, sf):
    rows = read(spark, sf, "events")
    parts = [countmin.build(rows.filter(f"event_id % 3 = {i}"), [F.col("user_id")], 3, 64, "cm", "portable") for i in range(3)]
    return countmin.merge(*parts)


# --- baselines -------------------------------------------------------------------


@add("base_row_sample", f"""
with s as (select * from orders order by {H(7, 'o_orderkey')}, o_orderkey limit 1000), t as (select o_custkey, o_orderpriority, count(*) as n from s group by all),
g as (select sum(n) as n_x, max(n) as kept from t group by o_custkey) select sum(n_x)::bigint as sampled, count(*) as groups, round(sum(kept) / sum(n_x), 6) as confidence from g""")
def _(spark, sf):
    return est(baselines.row_sample(read(spark, sf, "orders"), ORDERS_RULE, ["o_orderkey"], 1000, kind="portable"))


_GROUPS = f"with k as (select o_custkey from (select distinct o_custkey from orders) order by {H(9, 'o_custkey')}, o_custkey limit 100)"


@add("base_group_sample_all_rows", _GROUPS + ", t as (select o_custkey, o_orderpriority, count(*) as n from orders join k using (o_custkey) group by all), g as (select sum(n) as n_x, max(n) as kept from t group by o_custkey) select sum(n_x)::bigint as sampled, count(*) as groups, round(avg(kept / n_x), 6) as confidence from g")
def _(spark, sf):
    return est(baselines.group_sample(read(spark, sf, "orders"), ORDERS_RULE, ["o_orderkey"], 100, None, kind="portable"))


def _group_sql(value: str) -> str:
    return _GROUPS + f""", r as (select *, row_number() over (partition by o_custkey order by {H(8, 'o_orderkey')}, o_orderkey) as place, count(*) over (partition by o_custkey) as n_all from orders join k using (o_custkey)),
t as (select o_custkey, o_orderpriority, n_all, count(*) as n from r where place <= 5 group by all), g as (select o_custkey, n_all, sum(n) as n_x, max(n) as kept from t group by all)
select sum(n_x)::bigint as sampled, count(*) as groups, round({value}, 6) as confidence from g"""


@add("base_group_sample", _group_sql("avg(kept / n_x)"))
def _(spark, sf):
    return est(baselines.group_sample(read(spark, sf, "orders"), ORDERS_RULE, ["o_orderkey"], 100, 5, kind="portable"))


@add("base_group_sample_weighted", _group_sql("sum(kept / n_x * n_all) / sum(n_all)"))
def _(spark, sf):
    return est(baselines.group_sample(read(spark, sf, "orders"), ORDERS_RULE, ["o_orderkey"], 100, 5, True, kind="portable"))


@add("base_builtin_sample")
def _(spark, sf):
    return baselines.builtin_sample(read(spark, sf, "orders"), ORDERS_RULE, 0.2)


@add("base_builtin_sample_by")
def _(spark, sf):
    return baselines.builtin_sample_by(read(spark, sf, "orders"), ORDERS_RULE, "o_orderstatus", {"O": 0.5, "F": 0.2, "P": 1.0})


@add("base_builtin_tablesample")
def _(spark, sf):
    return baselines.builtin_tablesample(read(spark, sf, "orders"), ORDERS_RULE, 20)


@add("base_builtin_frequent_items", "select string_agg(distinct event_type, ',' order by event_type) as items from events")
def _(spark, sf):
    return baselines.builtin_frequent_items(read(spark, sf, "events"), ["event_type"]).select(F.array_join(F.array_sort("event_type_freqItems"), ",").alias("items"))


# --- over time, per pattern, discovery ---------------------------------------------

_LINE = f"""
with t as (select day, obj, event_type, count(*) as n from ({WEB}) group by all), g as (select day, obj, sum(n) as n_x, max(n) as kept from t group by all),
line as (select day as bucket, sum(n_x)::bigint as n, sum(n_x)::bigint as scope_rows, sum(kept)::bigint as keepers, round(sum(kept) / sum(n_x), 6) as confidence from g group by day)"""


def _timeline(spark, sf):
    return audit.timeline(web(spark, sf), Rule(["obj"], ["event_type"]), F.col("day"))


@add("audit_timeline", _LINE + " select * from line")
def _(spark, sf):
    return _timeline(spark, sf).select("bucket", "n", "scope_rows", "keepers", F.round("confidence", 6).alias("confidence"))


@add("audit_shift", _LINE.replace("round(sum(kept) / sum(n_x), 6)", "sum(kept) / sum(n_x)") + " select bucket, coalesce(abs(confidence - lag(confidence) over (order by bucket)) > 0.02, false) as alert from line")
def _(spark, sf):
    return audit.shift(_timeline(spark, sf), threshold=0.02).select("bucket", "alert")


@add("audit_first_significant", _LINE + " select min(bucket) as bucket from line where confidence >= 0.5")
def _(spark, sf):
    return audit.first_significant(_timeline(spark, sf), "bucket", 0.5, 0.5).select("bucket")


_BACKFILL = f"""
with rel as (select *, year(l_shipdate)::int as batch, {H(7, *LINE_ID)} as p1, {H(8, *LINE_ID)} as p2 from ({RETAIL})),
sizes as (select batch, count(*) as n from rel group by batch),
sample as (select * from rel qualify row_number() over (partition by batch order by p1, {LINE}) <= 500),
t as (select batch, count(*) as t from sample group by batch),
keys as (select batch, type, name, country, count(*) as w from sample group by all),
watched as (select r.*, w from rel r join keys k on r.batch is not distinct from k.batch and r.type = k.type and r.name = k.name and r.country = k.country
  qualify row_number() over (partition by r.batch, r.type, r.name, r.country order by p2, {", ".join("r." + c for c in LINE_ID)}) <= 20),
tuples as (select batch, type, name, country, w, price, tax, itemid, count(*) as n from watched where {_ECO} group by all),
tops as (select batch, w, max(n) / sum(n) as c from tuples group by batch, type, name, country, w)
select batch, any_value(n) as n, round(sum(w) / any_value(t), 6) as support, round(sum(w * c) / sum(w), 6) as confidence from tops join sizes using (batch) join t using (batch) group by batch"""


@add("audit_backfill", _BACKFILL)
def _(spark, sf):
    from ..plans.store import shared_dir

    # the view is joined once and dealt to the batches' folders; each summary then reads its own
    path = shared_dir(spark)
    retail(spark, sf).select(*dict.fromkeys([*RX, *RY, *LINE_ID]), F.year("l_shipdate").alias("year")).write.partitionBy("year").parquet(path)
    rows = spark.read.parquet(path)
    years = [r["year"] for r in rows.select("year").distinct().collect()]  # a summary of each, however long the history
    held = {y: two_scan.TwoScanSummary.build(rows.filter(F.col("year").eqNullSafe(F.lit(y))), RX, RY, LINE_ID, t=500, kind="portable") for y in years}
    return audit.backfill(held, retail_rule("economy")).select("batch", "n", F.round("support", 6).alias("support"), F.round("confidence", 6).alias("confidence"))


LOCAL = Rule(RX, RY, [Pattern(type="ECONOMY"), Pattern(country="NATION_1"), Pattern(type=["STANDARD", "PROMO"], country=NotIn(("NATION_1", "NATION_2")))], "local")
_LOCAL = f"""
with t as (select type, name, country, price, tax, itemid, count(*) as n from ({RETAIL}) group by all), g as (select type, name, country, sum(n) as n_x, max(n) as kept from t group by all),
l as (select 0 as pattern_id, * from g where type = 'ECONOMY' union all select 1, * from g where country = 'NATION_1' union all select 2, * from g where type in ('STANDARD', 'PROMO') and country not in ('NATION_1', 'NATION_2'))
select pattern_id, sum(n_x)::bigint as scope_rows, sum(kept)::bigint as keepers, round(sum(kept) / sum(n_x), 6) as confidence from l group by pattern_id"""


@add("local_confidence", _LOCAL)
def _(spark, sf):
    return audit.local_confidence(retail(spark, sf), LOCAL).withColumn("confidence", F.round("confidence", 6))


@add("local_fail_patterns", f"select pattern_id, round(1 - keepers / scope_rows, 6) as fail_confidence from ({_LOCAL}) where keepers / scope_rows <= 0.911")
def _(spark, sf):
    low = audit.fail_patterns(retail(spark, sf), LOCAL, 0.911)
    return low.select("pattern_id", F.round(1 - F.col("keepers") / F.col("scope_rows"), 6).alias("fail_confidence"))


@add("local_cube", f"""
with t as (select type, name, country, price, tax, itemid, count(*) as n from ({RETAIL}) group by all), g as (select type, name, country, sum(n) as n_x, max(n) as kept from t group by all)
select type, name, country, grouping(type, name, country)::bigint as gid, sum(n_x)::bigint as scope_rows, sum(kept)::bigint as keepers, round(sum(kept) / sum(n_x), 6) as confidence from g group by cube (type, name, country)""")
def _(spark, sf):
    return audit.cube(retail(spark, sf), RX, RY).withColumn("confidence", F.round("confidence", 6))


@add("local_cube_sampled", f"""
with rel as (select *, {H(8, *LINE_ID)} as p2 from ({RETAIL})), sample as (select * from rel order by {H(7, *LINE_ID)}, {LINE} limit 2500),
keys as (select type, country, count(*) as w from sample group by all),
watched as (select r.type, r.country, tax, w from rel r join keys k on r.type = k.type and r.country = k.country qualify row_number() over (partition by r.type, r.country order by p2, {LINE}) <= 20),
tuples as (select type, country, w, tax, count(*) as n from watched group by all), tops as (select type, country, w, max(n) / sum(n) as c from tuples group by type, country, w)
select type, country, grouping(type, country)::bigint as gid, round(sum(w) * ((select count(*) from rel) / 2500), 3) as scope_rows, round(sum(w * c) / sum(w), 6) as confidence from tops group by cube (type, country)""")
def _(spark, sf):
    held = two_scan.TwoScanSummary.build(retail(spark, sf), ["type", "country"], ["tax"], LINE_ID, kind="portable")
    return audit.cube_of_summary(held).select("type", "country", "gid", F.round("scope_rows", 3).alias("scope_rows"), F.round("confidence", 6).alias("confidence"))


@add("local_discover")
def _(spark, sf):
    """Greedy choice on the driver among the cells of the whole antecedent's cube; compared with brute force in the tests."""
    rows = retail(spark, sf)
    found = audit.discover(audit.cube(rows, RX, ["l_returnflag"]), RX, 0.53, 0.3, rows.count())
    return T.to_relation(spark, Rule(RX, ["l_returnflag"], found or [Pattern()]))


# --- generated relations --------------------------------------------------------------


def _closed(name, make, rule, sql):
    Q[name] = lambda spark, sf: brief(exact.exact(make(spark), rule))
    S[name] = sql


_XY = Rule(["x"], ["y"])
for _i, (_a, _b) in enumerate(((True, True), (True, False), (False, True), (False, False))):
    _n = 1000
    _keep = round(synth.hard_confidence(_n, _a, _b) * _n)
    _closed(f"synth_hard_{_i}", lambda s, a=_a, b=_b: synth.hard(s, 1000, a, b), _XY, f"select {_n}::bigint as n, {_n}::bigint as scope_rows, {1 + _n // 4}::bigint as groups, {_keep}::bigint as keepers, round({_keep} / {_n}, 6) as confidence")
_A, _B = [1, 0, 1, 0, 0, 1, 0, 0], [0, 1, 0, 0, 1, 0, 1, 0]
_BITS = ("o_orderpriority = '1-URGENT'", "o_orderpriority = '5-LOW'")
_exact("synth_disjoint", lambda s, d: synth.marked(read(s, d, "orders"), *_BITS), _XY, f"select 0::bigint as x, o_orderkey as y from orders where {_BITS[0]} union all select 0::bigint, o_orderkey from orders where {_BITS[1]}")
_closed("synth_meeting", lambda s: synth.disjoint(s, _A, _A), _XY, "select 6::bigint as n, 6::bigint as scope_rows, 1::bigint as groups, 2::bigint as keepers, round(2 / 6, 6) as confidence")
_HALVES = ("o_orderstatus = 'F'", "o_totalprice > 250000")
_exact("synth_hamming", lambda s, d: synth.paired(read(s, d, "orders"), *_HALVES), _XY, f"select o_orderkey as x, {_HALVES[0]} as y from orders union all select o_orderkey, {_HALVES[1]} from orders")


def dealt_sql(z: float, kind: int, groups: int = 2000, seed: int = 1) -> str:
    """The relation of ``synth.dealt``."""
    other = "h" if kind == 1 else "(h // 1000003) % greatest(1, floor(1 / greatest(c, 1e-9)))::bigint"
    return f"""
select x, (case when cast(h % 1000003 as double) / 1000003.0 < c then 0 else 1 + {other} end)::bigint as y
from (select *, cast({H(seed, "x")} as double) / 1152921504606846976.0 as c
  from (select h, least({groups}, floor(pow(1 + cast(h as double) / 1152921504606846976.0 * ({(groups + 1) ** (1 - z) - 1!r})::double, ({1 / (1 - z)!r})::double)))::bigint as x
    from (select {H(seed, "l_orderkey", "l_linenumber")} as h from lineitem)))"""


for _kind in (1, 2):
    for _z in (0.4, 0.8, 1.8):
        _exact(f"synth_family{_kind}_z{str(_z).replace('.', '')}", lambda s, d, k=_kind, z=_z: synth.dealt(read(s, d, "lineitem"), z, k), _XY, dealt_sql(_z, _kind))


@add("synth_source", "select 2000::bigint as n, 2000::bigint as positions, 50::bigint as groups, true as mostly_kept")
def _(spark, sf):
    """The readers draw from seeded generators of their own, which SQL lacks: counts and the planted share are checked."""
    synth.register_source(spark)
    rows = spark.read.format("rule_synthetic").options(n="2000", groups="50").load()
    kept = exact.exact(rows, _XY).select("confidence")
    return rows.agg(F.count("*").alias("n"), F.count_distinct("pos").alias("positions"), F.count_distinct("x").alias("groups")).crossJoin(kept).select("n", "positions", "groups", F.col("confidence").between(0.85, 0.95).alias("mostly_kept"))
