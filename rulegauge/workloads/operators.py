"""The relational operators around the methods, each on the tables it serves."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import tableau as T
from ..functions.hashing import file_identity, portable
from ..model import Between, Cmp, Like, NotIn, Pattern, Rule
from ..operators import countmin
from ..operators.exact import in_scope, pairs
from ..plans import sqlface
from ..plans.store import shared_dir
from ..sources import tables
from ..sources.tables import read
from ..sources.views import retail, web
from .methods import RETAIL, WEB, H

Q: dict = {}
S: dict[str, str] = {}


def add(name: str, sql: str | None = None):
    def put(fn):
        Q[name] = fn
        if sql:
            S[name] = sql
        return fn

    return put


# --- sources and sinks --------------------------------------------------------


@add("op_scan_counts", " union all ".join(f"select '{t}' as name, count(*) as n from {t}" for t in tables.TABLES))
def _(spark, sf):
    out = None
    for t in tables.TABLES:
        one = read(spark, sf, t).agg(F.count("*").alias("n")).select(F.lit(t).alias("name"), "n")
        out = one if out is None else out.union(one)
    return out


@add("op_formats_roundtrip", " union all ".join(f"select '{k}' as kind, count(*) as n, sum(o_custkey)::bigint as keys, count(distinct o_orderpriority) as priorities from orders" for k in ("csv", "json", "orc")))
def _(spark, sf):
    rows, out = read(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_orderpriority"), None
    for kind in ("csv", "json", "orc"):
        path = shared_dir(spark)
        tables.write(rows, path, kind)
        back = tables.read_text(spark, path, kind, rows.schema)
        one = back.agg(F.count("*").alias("n"), F.sum("o_custkey").alias("keys"), F.count_distinct("o_orderpriority").alias("priorities")).select(F.lit(kind).alias("kind"), "n", "keys", "priorities")
        out = one if out is None else out.union(one)
    return out


@add("op_row_identity", "select 'lineitem.parquet' as row_file, count(*) as n, count(*) as distinct_n, count(*) - 1 as last from lineitem")
def _(spark, sf):
    rows = file_identity(read(spark, sf, "lineitem"))
    table_of = F.regexp_extract("row_file", r"([^/]*\.parquet)(/[^/]*)?$", 1).alias("row_file")
    return rows.groupBy(table_of).agg(F.count("*").alias("n"), F.count_distinct("row_file", "row_index").alias("distinct_n"), F.max("row_index").alias("last"))


@add("op_sql_rule", sqlface.exact_sql("select * from orders", Rule(["o_custkey"], ["o_orderpriority"])))
def _(spark, sf):
    read(spark, sf, "orders").createOrReplaceTempView("rulegauge_orders")
    return sqlface.confidence(spark, "select * from rulegauge_orders", Rule(["o_custkey"], ["o_orderpriority"]))


@add("op_summary_roundtrip", "select o_orderstatus as batch, count(*) as n, max(o_custkey) as top from orders where o_orderstatus <> 'P' group by 1 union all select 'P', 0, -1")
def _(spark, sf):
    path = shared_dir(spark)
    rows = read(spark, sf, "orders").groupBy(F.col("o_orderstatus").alias("batch")).agg(F.count("*").alias("n"), F.max("o_custkey").alias("top"))
    tables.write(rows, path, partition_by=["batch"])
    # one partition is replaced, the others stay
    tables.upsert_partitions(spark.createDataFrame([(0, -1, "P")], "n long, top long, batch string"), path, ["batch"])
    return spark.read.schema("n long, top long, batch string").parquet(path).select("batch", "n", "top")


@add("op_observed_rows", "select count(*) as n, true as ran from lineitem")
def _(spark, sf):
    seconds, n = tables.timed(read(spark, sf, "lineitem").select("l_orderkey"))
    return spark.createDataFrame([(n, seconds >= 0)], "n long, ran boolean")


# --- projection and conditions --------------------------------------------------


@add("op_project_pairs", "select o_custkey as x, o_orderpriority as y, o_orderkey from orders")
def _(spark, sf):
    return pairs(read(spark, sf, "orders"), Rule(["o_custkey"], ["o_orderpriority"]), "o_orderkey").select(F.col("x.o_custkey").alias("x"), F.col("y.o_orderpriority").alias("y"), "o_orderkey")


@add("op_derived_groups", "select floor(o_totalprice / 50000)::bigint as price_grp, date_trunc('month', o_orderdate)::date as month, count(*) as n from orders group by all")
def _(spark, sf):
    rows = read(spark, sf, "orders").withColumns({"price_grp": F.floor(F.col("o_totalprice") / 50000), "month": F.to_date(F.date_trunc("month", "o_orderdate"))})
    return rows.groupBy("price_grp", "month").agg(F.count("*").alias("n"))


@add("op_null_safe", "with p as (select p_partkey, nullif(p_brand, (select min(p_brand) from part)) as brand from part) select count(*) filter (brand is not distinct from null) as nulls, count(*) filter (brand = null) as equal_null, count(*) as n from p")
def _(spark, sf):
    p = read(spark, sf, "part")
    low = p.agg(F.min("p_brand").alias("low"))
    p = p.crossJoin(low).select(F.nullif("p_brand", "low").alias("brand"))  # one row
    return p.agg(F.count_if(F.col("brand").eqNullSafe(F.lit(None))).alias("nulls"), F.count_if(F.col("brand") == F.lit(None)).alias("equal_null"), F.count("*").alias("n"))


@add("op_cells", """
select count(*) filter (p_type in ('ECONOMY', 'PROMO')) as one_of, count(*) filter (p_type not in ('ECONOMY')) as not_in, count(*) filter (p_size between 10 and 20) as between_,
  count(*) filter (p_brand like '%1') as like_, count(*) filter (p_retailprice < 1200) as less, count(*) filter (p_name is null) as null_, count(*) filter (regexp_matches(p_brand, '[0-9]1$')) as rlike_ from part""")
def _(spark, sf):
    from ..model import IsNull, OneOf

    c = {"one_of": ("p_type", OneOf(("ECONOMY", "PROMO"))), "not_in": ("p_type", NotIn(("ECONOMY",))), "between_": ("p_size", Between(10, 20)), "like_": ("p_brand", Like("%1")), "less": ("p_retailprice", Cmp("<", 1200)), "null_": ("p_name", IsNull())}
    p = read(spark, sf, "part")
    return p.agg(*[F.count_if(k.test(F.col(a))).alias(n) for n, (a, k) in c.items()], F.count_if(F.col("p_brand").rlike("[0-9]1$")).alias("rlike_"))


@add("op_tableau_filter", f"select type, country, count(*) as n from ({RETAIL}) where type in ('ECONOMY', 'STANDARD') or country = 'NATION_3' group by all")
def _(spark, sf):
    rule = Rule(["type", "country"], ["price"], [Pattern(type="ECONOMY"), Pattern(type="STANDARD"), Pattern(country="NATION_3")])
    return retail(spark, sf).filter(T.scope(rule)).groupBy("type", "country").agg(F.count("*").alias("n"))


@add("op_subquery_scope", "select o_orderpriority, count(*) as n from orders o where exists (select 1 from customer c where c.c_custkey = o.o_custkey and c.c_mktsegment = 'BUILDING') and o_totalprice > (select avg(o_totalprice) from orders) group by 1")
def _(spark, sf):
    read(spark, sf, "orders").createOrReplaceTempView("rg_o")
    read(spark, sf, "customer").createOrReplaceTempView("rg_c")
    return spark.sql("select o_orderpriority, count(*) as n from rg_o o where exists (select 1 from rg_c c where c.c_custkey = o.o_custkey and c.c_mktsegment = 'BUILDING') and o_totalprice > (select avg(o_totalprice) from rg_o) group by 1")


# --- joins ------------------------------------------------------------------------

_KEYS = f"with k as (select l_orderkey, count(*) as w from (select * from lineitem order by {H(7, 'l_orderkey', 'l_linenumber', 'l_partkey', 'l_suppkey', 'l_quantity')}, l_orderkey limit 200) group by 1)"


def _keys(spark, sf) -> DataFrame:
    line = read(spark, sf, "lineitem")
    top = line.withColumn("p", portable(7, "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity")).orderBy("p", "l_orderkey").limit(200)
    return top.groupBy("l_orderkey").agg(F.count("*").alias("w"))


@add("op_join_broadcast", _KEYS + " select l_orderkey, w, count(*) as n from lineitem join k using (l_orderkey) group by all")
def _(spark, sf):
    return read(spark, sf, "lineitem").join(F.broadcast(_keys(spark, sf)), "l_orderkey").groupBy("l_orderkey", "w").agg(F.count("*").alias("n"))


@add("op_join_semi", _KEYS + " select l_returnflag, count(*) as n from lineitem where l_orderkey in (select l_orderkey from k) group by 1")
def _(spark, sf):
    return read(spark, sf, "lineitem").join(F.broadcast(_keys(spark, sf)), "l_orderkey", "left_semi").groupBy("l_returnflag").agg(F.count("*").alias("n"))


@add("op_join_anti", "select lang, count(*) as n from documents where doc_id not in (select doc_id from labels) group by 1")
def _(spark, sf):
    return read(spark, sf, "documents").join(read(spark, sf, "labels"), "doc_id", "left_anti").groupBy("lang").agg(F.count("*").alias("n"))


_OL = "select o_orderpriority, l_returnflag, count(*) as n from lineitem join orders on l_orderkey = o_orderkey group by all"


def _ol(spark, sf, hint):
    o = read(spark, sf, "orders").hint(hint)
    return read(spark, sf, "lineitem").join(o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority", "l_returnflag").agg(F.count("*").alias("n"))


add("op_join_merge", _OL)(lambda spark, sf: _ol(spark, sf, "merge"))
add("op_join_shuffle_hash", _OL)(lambda spark, sf: _ol(spark, sf, "shuffle_hash"))


@add("op_join_star", f"select country, type, count(*) as n from ({RETAIL}) group by all")
def _(spark, sf):
    return retail(spark, sf).groupBy("country", "type").agg(F.count("*").alias("n"))


_FULL = "with a as (select o_custkey as x, count(*) as n from orders where o_orderstatus = 'F' group by 1), b as (select o_custkey as x, count(*) as m from orders where o_orderstatus = 'O' group by 1)"


@add("op_join_full_outer", _FULL + " select coalesce(a.x, b.x) as x, a.n as truth, b.m as estimate from a full outer join b on a.x = b.x")
def _(spark, sf):
    o = read(spark, sf, "orders")
    a = o.filter("o_orderstatus = 'F'").groupBy(F.col("o_custkey").alias("x")).agg(F.count("*").alias("truth"))
    b = o.filter("o_orderstatus = 'O'").groupBy(F.col("o_custkey").alias("x")).agg(F.count("*").alias("estimate"))
    return a.join(b, "x", "full_outer")


@add("op_join_theta", "with t as (select * from (values (0, 500.0, 1000.0), (1, 900.0, 1500.0), (2, 1400.0, 3000.0)) t(pattern_id, low, high)) select pattern_id, count(*) as n from part join t on p_retailprice >= low and p_retailprice < high group by 1")
def _(spark, sf):
    t = spark.createDataFrame([(0, 500.0, 1000.0), (1, 900.0, 1500.0), (2, 1400.0, 3000.0)], "pattern_id int, low double, high double")
    p = read(spark, sf, "part")
    # a tableau of three rows, broadcast against the relation
    return p.join(F.broadcast(t), (p.p_retailprice >= t.low) & (p.p_retailprice < t.high)).groupBy("pattern_id").agg(F.count("*").alias("n"))


@add("op_join_interval", "with b as (select k, k * 40000.0 as low, (k + 1) * 40000.0 as high from range(0, 20) t(k)) select k, count(*) as n from orders join b on o_totalprice >= low and o_totalprice < high group by 1")
def _(spark, sf):
    b = spark.range(20).select(F.col("id").alias("k"), (F.col("id") * 40000.0).alias("low"), ((F.col("id") + 1) * 40000.0).alias("high"))
    # both sides carry the bins an interval touches, which turns the range into an equality
    b = b.withColumn("bin", F.explode(F.sequence(F.floor(F.col("low") / 50000), F.floor(F.col("high") / 50000))))
    o = read(spark, sf, "orders").select("o_totalprice").withColumn("bin", F.floor(F.col("o_totalprice") / 50000))
    return o.join(b, "bin").filter("o_totalprice >= low and o_totalprice < high").groupBy("k").agg(F.count("*").alias("n"))


@add("op_join_asof", """
with l as (select event_id, user_id, ts from events where event_id % 10 = 0), r as (select event_id as prev_id, user_id, ts from events where event_id % 10 <> 0)
select l.event_id, max(r.ts) as prev_ts from l left join r on l.user_id = r.user_id and r.ts <= l.ts group by l.event_id""")
def _(spark, sf):
    e = read(spark, sf, "events").select("event_id", "user_id", "ts")
    # the two sides of the join are a split of all events: a tenth asks, the rest answers
    # one sorted pass per user instead of a range join: the last other row so far
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_id") % 10 == 0).rowsBetween(Window.unboundedPreceding, 0)
    seen = e.withColumn("prev_ts", F.max(F.when(F.col("event_id") % 10 != 0, F.col("ts"))).over(w))
    return seen.filter("event_id % 10 = 0").select("event_id", "prev_ts")


@add("op_violating_pairs", "select a.o_orderkey as a, b.o_orderkey as b from orders a join orders b on a.o_custkey = b.o_custkey and a.o_orderpriority <> b.o_orderpriority and a.o_orderkey < b.o_orderkey")
def _(spark, sf):
    """Every pair, as a violation is defined; a large group has as many as the square of its rows (the witnesses below do not)."""
    o = read(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_orderpriority")
    a, b = o.alias("a"), o.alias("b")
    on = (F.col("a.o_custkey") == F.col("b.o_custkey")) & (F.col("a.o_orderpriority") != F.col("b.o_orderpriority")) & (F.col("a.o_orderkey") < F.col("b.o_orderkey"))
    return a.join(b, on).select(F.col("a.o_orderkey").alias("a"), F.col("b.o_orderkey").alias("b"))


@add("op_violating_witnesses", "with f as (select o_custkey, min(o_orderkey) as a, arg_min(o_orderpriority, o_orderkey) as p from orders group by 1) select a, o_orderkey as b from orders join f using (o_custkey) where o_orderpriority <> p")
def _(spark, sf):
    """A group's first row with each row that disagrees with it: every violating group shows, in as many pairs as it has rows."""
    o = read(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_orderpriority")
    first = o.groupBy("o_custkey").agg(F.min("o_orderkey").alias("a"), F.min_by("o_orderpriority", "o_orderkey").alias("p"))
    return o.join(first, "o_custkey").filter(F.col("o_orderpriority") != F.col("p")).select("a", F.col("o_orderkey").alias("b"))


@add("op_lateral_top", "select r_regionkey, n_nationkey from (select r_regionkey, n_nationkey, row_number() over (partition by r_regionkey order by n_nationkey) as k from region join nation on n_regionkey = r_regionkey) where k <= 2")
def _(spark, sf):
    read(spark, sf, "region").createOrReplaceTempView("rg_region")
    read(spark, sf, "nation").createOrReplaceTempView("rg_nation")
    return spark.sql("select r_regionkey, t.n_nationkey from rg_region, lateral (select n_nationkey from rg_nation where n_regionkey = r_regionkey order by n_nationkey limit 2) t")


# --- aggregation --------------------------------------------------------------------


@add("op_count_distinct", "select l_returnflag, count(distinct l_partkey) as parts, count(distinct l_suppkey) as suppliers from lineitem group by 1")
def _(spark, sf):
    return read(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@add("op_approx_distinct", "select count(distinct l_partkey) as truth, true as close from lineitem")
def _(spark, sf):
    line = read(spark, sf, "lineitem")
    out = line.agg(F.approx_count_distinct("l_partkey").alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("hll"), F.count_distinct("l_partkey").alias("truth"))
    close = (F.abs(F.col("approx") - F.col("truth")) < 0.15 * F.col("truth")) & (F.abs(F.col("hll") - F.col("truth")) < 0.1 * F.col("truth"))
    return out.select("truth", close.alias("close"))


@add("op_max_by_winner", "with t as (select o_custkey, o_orderpriority, count(*) as n from orders group by all) select o_custkey, max(n) as n, arg_max(o_orderpriority, (n, o_orderpriority)) as winner from t group by 1")
def _(spark, sf):
    t = read(spark, sf, "orders").groupBy("o_custkey", "o_orderpriority").agg(F.count("*").alias("n"))
    return t.groupBy("o_custkey").agg(F.max("n").alias("n"), F.max_by("o_orderpriority", F.struct("n", "o_orderpriority")).alias("winner"))


@add("op_filter_agg", f"select type, count(*) filter (price < 500) as cheap, bool_and(tax < 9) as all_low, bool_or(tax = 8) as some_high from ({RETAIL}) group by 1")
def _(spark, sf):
    return retail(spark, sf).groupBy("type").agg(F.count_if(F.col("price") < 500).alias("cheap"), F.bool_and(F.col("tax") < 9).alias("all_low"), F.bool_or(F.col("tax") == 8).alias("some_high"))


@add("op_grouping_sets", f"select type, country, count(*) as n from ({RETAIL}) group by grouping sets ((type), (country), (type, country))")
def _(spark, sf):
    return retail(spark, sf).groupingSets([["type"], ["country"], ["type", "country"]], "type", "country").agg(F.count("*").alias("n")).select("type", "country", "n")


@add("op_rollup", f"select r_name, country, count(*) as n, grouping(r_name, country)::bigint as gid from ({RETAIL}) join region on r_regionkey = n_regionkey group by rollup (r_name, country)")
def _(spark, sf):
    rows = retail(spark, sf).join(read(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.rollup("r_name", "country").agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


@add("op_median", "select o_orderstatus, round(median(o_totalprice), 4) as med, round(quantile_cont(o_totalprice, 0.9), 4) as p90 from orders group by 1")
def _(spark, sf):
    return read(spark, sf, "orders").groupBy("o_orderstatus").agg(F.round(F.median("o_totalprice"), 4).alias("med"), F.round(F.percentile("o_totalprice", 0.9), 4).alias("p90"))


def _collected(o: DataFrame) -> DataFrame:
    return o.groupBy("o_custkey").agg(F.array_join(F.transform(F.array_sort(F.collect_list("o_orderkey")), lambda x: x.cast("string")), ",").alias("orders"))


@add("op_collect_sorted", "select o_custkey, string_agg(o_orderkey::varchar, ',' order by o_orderkey) as orders from orders group by 1")
def _(spark, sf):
    return _collected(read(spark, sf, "orders"))


@add("op_count_min_binary", "select count(*) as total, count(*) as row_sum, true as never_under from events")
def _(spark, sf):
    e = read(spark, sf, "events")
    row = countmin.binary(e, "user_id", 0.01, 0.95).first()
    total, depth, width, _, cells = countmin.read_binary(bytes(row["sketch"]))
    most = e.groupBy("user_id").count().agg(F.max("count")).first()[0]
    return spark.createDataFrame([(total, int(cells[0].sum()), bool((cells.max(1) >= most).all()))], "total long, row_sum long, never_under boolean")


@add("op_frequent_items", "select event_type as item, count(*) as count from events group by 1")
def _(spark, sf):
    read(spark, sf, "events").createOrReplaceTempView("rg_events")
    return spark.sql("select inline(approx_top_k_estimate(approx_top_k_combine(s), 5)) from (select approx_top_k_accumulate(event_type) as s from rg_events group by user_id)")


@add("op_moments", "select event_type, count(*) as n, round(avg(value), 6) as mean, round(stddev_samp(value), 6) as sd, round(var_samp(value), 4) as var, round(corr(value, user_id), 6) as r from events group by 1")
def _(spark, sf):
    return read(spark, sf, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.avg("value"), 6).alias("mean"), F.round(F.stddev_samp("value"), 6).alias("sd"), F.round(F.var_samp("value"), 4).alias("var"), F.round(F.corr("value", "user_id"), 6).alias("r"))


@add("op_having", "select l_orderkey, count(*) as n from lineitem group by 1 having count(*) > 6")
def _(spark, sf):
    return read(spark, sf, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("n")).filter("n > 6")


@add("op_pivot", "select o_orderpriority, count(*) filter (o_orderstatus = 'F') as f, count(*) filter (o_orderstatus = 'O') as o, count(*) filter (o_orderstatus = 'P') as p from orders group by 1")
def _(spark, sf):
    out = read(spark, sf, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0)
    return out.select("o_orderpriority", *[F.col(c).alias(c.lower()) for c in ("F", "O", "P")])


@add("op_unpivot", "select p_partkey, 'p_brand' as attr, p_brand as value from part union all select p_partkey, 'p_type', p_type from part")
def _(spark, sf):
    return read(spark, sf, "part").select("p_partkey", "p_brand", "p_type").unpivot("p_partkey", ["p_brand", "p_type"], "attr", "value")


# --- windows, order, sets -------------------------------------------------------------


@add("op_row_number", "select o_orderkey from (select o_orderkey, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as k from orders) where k <= 3")
def _(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return read(spark, sf, "orders").withColumn("k", F.row_number().over(w)).filter("k <= 3").select("o_orderkey")


@add("op_rank_ties", """
with t as (select o_custkey, o_orderpriority, count(*) as n from orders group by all)
select *, rank() over w as r, dense_rank() over w as d, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd, ntile(2) over (partition by o_custkey order by n desc, o_orderpriority)::int as nt from t window w as (partition by o_custkey order by n desc)""")
def _(spark, sf):
    t = read(spark, sf, "orders").groupBy("o_custkey", "o_orderpriority").agg(F.count("*").alias("n"))
    w = Window.partitionBy("o_custkey").orderBy(F.desc("n"))
    out = t.withColumns({"r": F.rank().over(w), "d": F.dense_rank().over(w), "pr": F.round(F.percent_rank().over(w), 6), "cd": F.round(F.cume_dist().over(w), 6), "nt": F.ntile(2).over(Window.partitionBy("o_custkey").orderBy(F.desc("n"), "o_orderpriority"))})
    return out.withColumns({c: F.col(c).cast("bigint") for c in ("r", "d")})


_DAYS = "with d as (select day(ts)::int as day, count(*) as n from events group by 1)"


def _days(spark, sf):
    return read(spark, sf, "events").groupBy(F.day("ts").alias("day")).agg(F.count("*").alias("n"))


@add("op_lag_drift", _DAYS + " select day, n - lag(n) over (order by day) as change, lead(n) over (order by day) as next, nth_value(n, 2) over (order by day) as second from d")
def _(spark, sf):
    w = Window.orderBy("day")  # one row a day
    return _days(spark, sf).select("day", (F.col("n") - F.lag("n").over(w)).alias("change"), F.lead("n").over(w).alias("next"), F.nth_value("n", 2).over(w).alias("second"))


@add("op_moving_rows", _DAYS + " select day, sum(n) over (order by day rows between 6 preceding and current row)::bigint as n7 from d")
def _(spark, sf):
    return _days(spark, sf).select("day", F.sum("n").over(Window.orderBy("day").rowsBetween(-6, 0)).alias("n7"))


@add("op_moving_range", "select event_id, count(*) over (partition by user_id order by epoch(ts)::bigint range between 604800 preceding and current row) as n7 from events")
def _(spark, sf):
    # seconds are rounded as SQL casts them: to the nearest, halves to even
    e = read(spark, sf, "events").withColumn("sec", F.rint(F.unix_micros(F.col("ts").cast("timestamp")) / 1e6).cast("bigint"))
    return e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("sec").rangeBetween(-604800, 0)).alias("n7"))


@add("op_sort", "select o_orderkey from orders order by o_totalprice desc, o_orderkey")
def _(spark, sf):
    return read(spark, sf, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").select("o_orderkey")


@add("op_topk_worst_groups", "with t as (select o_custkey, o_orderpriority, count(*) as n from orders group by all) select o_custkey, round(max(n) / sum(n), 6) as conf from t group by 1 order by max(n) / sum(n), o_custkey limit 20 offset 5")
def _(spark, sf):
    t = read(spark, sf, "orders").groupBy("o_custkey", "o_orderpriority").agg(F.count("*").alias("n"))
    g = t.groupBy("o_custkey").agg((F.max("n") / F.sum("n")).alias("c"))
    return g.orderBy("c", "o_custkey").offset(5).limit(20).select("o_custkey", F.round("c", 6).alias("conf"))


@add("op_union_cells", "select depth, sum(cnt)::bigint as cnt from (select 0 as depth, count(*) as cnt from events union all select 1, count(*) from orders union all select 0, count(*) from labels) group by 1")
def _(spark, sf):
    one = lambda t, d: read(spark, sf, t).agg(F.count("*").alias("cnt")).select(F.lit(d).alias("depth"), "cnt")
    return countmin.merge(one("events", 0), one("orders", 1).select("cnt", "depth"), one("labels", 0))


@add("op_intersect", "select user_id from events where day(ts) <= 15 intersect select user_id from events where day(ts) > 15")
def _(spark, sf):
    e = read(spark, sf, "events")
    return e.filter(F.day("ts") <= 15).select("user_id").intersect(e.filter(F.day("ts") > 15).select("user_id"))


@add("op_except", "select user_id, event_type from events where day(ts) <= 15 except all select user_id, event_type from events where day(ts) > 15")
def _(spark, sf):
    e = read(spark, sf, "events")
    return e.filter(F.day("ts") <= 15).select("user_id", "event_type").exceptAll(e.filter(F.day("ts") > 15).select("user_id", "event_type"))


@add("op_distinct", "select source, count(*) as texts from (select distinct source, text from documents) group by 1")
def _(spark, sf):
    return read(spark, sf, "documents").dropDuplicates(["source", "text"]).groupBy("source").agg(F.count("*").alias("texts"))


@add("op_random_split", "select count(*) as n, true as about_a_fifth from lineitem")
def _(spark, sf):
    a, b = read(spark, sf, "lineitem").randomSplit([0.8, 0.2], seed=3)
    parts = a.select(F.lit(0).alias("part")).union(b.select(F.lit(1).alias("part"))).agg(F.count("*").alias("n"), F.avg("part").alias("share"))
    return parts.select("n", F.col("share").between(0.17, 0.23).alias("about_a_fifth"))


# --- functions ------------------------------------------------------------------------


@add("op_string_keys", """
select page_id, regexp_extract(url, '^https?://([^/]+)', 1) as host, split_part(url, '/', 4) as lang, lower(substr(md5(url), 1, 8)) as key, length(trim(url))::int as len, lpad(page_id::varchar, 6, '0') as padded,
  instr(html, '<article')::int as at, left(sha256(url), 8) as sha, regexp_replace(url, '[?#].*$', '') as clean from pages""")
def _(spark, sf):
    u = F.col("url")
    return read(spark, sf, "pages").select(
        "page_id", F.regexp_extract(u, "^https?://([^/]+)", 1).alias("host"), F.split_part(u, F.lit("/"), F.lit(4)).alias("lang"), F.lower(F.substring(F.md5(u), 1, 8)).alias("key"), F.length(F.trim(u)).alias("len"),
        F.lpad(F.col("page_id").cast("string"), 6, "0").alias("padded"), F.instr("html", "<article").alias("at"), F.left(F.sha2(u, 256), F.lit(8)).alias("sha"), F.regexp_replace(u, "[?#].*$", "").alias("clean"),
    )


@add("op_date_keys", "select o_orderkey, year(o_orderdate)::int as y, month(o_orderdate)::int as m, day(o_orderdate)::int as d, date_trunc('month', o_orderdate)::date as mon, date_diff('day', o_orderdate::date, date '2000-01-01')::int as left_, (o_orderdate::date + interval 1 month)::date as later from orders")
def _(spark, sf):
    d = F.col("o_orderdate")
    return read(spark, sf, "orders").select("o_orderkey", F.year(d).alias("y"), F.month(d).alias("m"), F.day(d).alias("d"), F.to_date(F.date_trunc("month", d)).alias("mon"), F.date_diff(F.lit("2000-01-01").cast("date"), F.to_date(d)).alias("left_"), F.add_months(F.to_date(d), 1).alias("later"))


@add("op_math_bands", "select o_orderkey, floor(log2(o_totalprice))::bigint as band, round(sqrt(o_totalprice), 6) as root, (o_orderkey // 7) as q, o_orderkey % 7 as rem, least(o_custkey, 100) as lo, greatest(o_custkey, 100) as hi, abs(o_custkey - 100) as dist from orders")
def _(spark, sf):
    p, k, c = F.col("o_totalprice"), F.col("o_orderkey"), F.col("o_custkey")
    return read(spark, sf, "orders").select("o_orderkey", F.floor(F.log2(p)).alias("band"), F.round(F.sqrt(p), 6).alias("root"), F.call_function("div", k, F.lit(7)).alias("q"), F.pmod(k, F.lit(7)).cast("bigint").alias("rem"), F.least(c, F.lit(100)).cast("bigint").alias("lo"), F.greatest(c, F.lit(100)).cast("bigint").alias("hi"), F.abs(c - 100).alias("dist"))


@add("op_portable_hash", f"select o_orderkey, {H('t', 'o_orderkey', 'o_custkey')} as h from orders")
def _(spark, sf):
    return read(spark, sf, "orders").select("o_orderkey", portable("t", "o_orderkey", "o_custkey").alias("h"))


@add("op_array_levels", """
select vec_id, len(embedding)::int as n, round(list_sum(list_transform(embedding, lambda x: x::double * x::double)), 4) as norm2, len(list_filter(embedding, lambda x: x > 0))::int as positive,
  round(list_max(embedding)::double, 6) as top from embeddings""")
def _(spark, sf):
    e = F.col("embedding")
    return read(spark, sf, "embeddings").select(
        "vec_id", F.size(e).alias("n"), F.round(F.aggregate(e, F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")), 4).alias("norm2"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"), F.round(F.array_max(e).cast("double"), 6).alias("top")
    )


@add("op_map_weights", "select user_id, count(*) filter (event_type = 'click') as clicks, count(distinct event_type)::int as kinds from events group by 1")
def _(spark, sf):
    t = read(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = t.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.element_at(F.map_filter("m", lambda k, v: k == "click"), "click"), F.lit(0)).cast("bigint").alias("clicks"), F.size(F.map_keys("m")).alias("kinds"))


@add("op_json_key", "select (props->>'k')::int as k, count(*) as n from events group by 1")
def _(spark, sf):
    e = read(spark, sf, "events").withColumn("j", F.from_json("props", "k int"))
    return e.groupBy("j.k").agg(F.count("*").alias("n"))


@add("op_variant_key", "select (props->>'k')::int % 10 as k, count(*) as n from events group by 1")
def _(spark, sf):
    k = F.variant_get(F.parse_json("props"), "$.k", "int") % 10
    return read(spark, sf, "events").groupBy(k.alias("k")).agg(F.count("*").alias("n"))


@add("op_struct_groups", "select l_returnflag, l_linestatus, count(*) as n from lineitem group by all")
def _(spark, sf):
    return read(spark, sf, "lineitem").groupBy(F.struct("l_returnflag", "l_linestatus").alias("x")).agg(F.count("*").alias("n")).select("x.*", "n")


@add("op_empty_scope", "select 0::bigint as n, cast(null as double) as confidence, 'none' as note")
def _(spark, sf):
    e = read(spark, sf, "orders").filter("o_custkey < 0").agg(F.count("*").alias("n"), F.sum("o_custkey").alias("s"))
    return e.select("n", F.try_divide(F.col("s").cast("double"), F.col("n").cast("double")).alias("confidence"), F.coalesce(F.col("s").cast("string"), F.lit("none")).alias("note"))


@add("op_bisect_udf", "select o_orderkey, least(floor(o_totalprice / 1000), 600)::bigint as at from orders")
def _(spark, sf):
    @F.pandas_udf("long")
    def place(v: pd.Series) -> pd.Series:
        import numpy as np

        edges = np.arange(1, 601) * 1000.0
        return pd.Series(np.searchsorted(edges, v.to_numpy(), side="right"))

    return read(spark, sf, "orders").select("o_orderkey", place("o_totalprice").alias("at"))


@add("op_udtf_rule", "with t as (select o_custkey, o_orderpriority, count(*) as n from orders group by all), g as (select sum(n) as n_x, max(n) as kept from t group by o_custkey) select sum(n_x)::bigint as scope_rows, sum(kept)::bigint as keepers from g")
def _(spark, sf):
    sqlface.register(spark)
    read(spark, sf, "orders").selectExpr("o_custkey as x", "o_orderpriority as y").createOrReplaceTempView("rg_pairs")
    return spark.sql("select sum(n_x) as scope_rows, sum(kept) as keepers from group_confidence(table(rg_pairs) partition by x)")


@add("op_cogroup_compare", _FULL + " select coalesce(a.x, b.x) as x, coalesce(b.m, 0) - coalesce(a.n, 0) as diff from a full outer join b on a.x = b.x")
def _(spark, sf):
    o = read(spark, sf, "orders").select(F.col("o_custkey").alias("x"), "o_orderstatus")
    side = lambda s: o.filter(F.col("o_orderstatus") == s).groupBy("x").agg(F.count("*").alias("n"))

    def compare(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        x = (a if len(a) else b)["x"].iloc[0]
        return pd.DataFrame({"x": [x], "diff": [int(b["n"].sum()) - int(a["n"].sum())]})

    return side("F").groupBy("x").cogroup(side("O").groupBy("x")).applyInPandas(compare, "x long, diff long")


@add("op_partition_control", "select o_custkey % 4 as part, count(*) as n from orders group by 1")
def _(spark, sf):
    o = read(spark, sf, "orders").select((F.col("o_custkey") % 4).alias("part"))
    return o.hint("rebalance", "part").repartition(4, "part").groupBy("part").agg(F.count("*").alias("n")).coalesce(1)


@add("op_checkpoint", "select o_orderpriority, count(*) as n from orders group by 1")
def _(spark, sf):
    shared_dir(spark)  # makes sure a checkpoint folder is set
    if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(spark.conf.get("spark.checkpoint.dir"))
    return read(spark, sf, "orders").groupBy("o_orderpriority").agg(F.count("*").alias("n")).checkpoint()


_ROLLED = r"""
with recursive top as (select concat_ws(',', l_returnflag, l_linestatus, cast(l_linenumber as {text})) as pattern, count(*) as n from {line} group by 1),
up(k, pattern, n) as (select 1, pattern, n from top union all select k + 1, regexp_replace(pattern, ',?[^,]*$', ''), n from up where k < 4)
select k, pattern, cast(sum(n) as bigint) as n from up group by 1, 2"""


@add("op_cte", _ROLLED.format(line="lineitem", text="varchar"))
def _(spark, sf):
    """Support of every pattern, each step leaving out the last attribute."""
    read(spark, sf, "lineitem").createOrReplaceTempView("rg_cte")
    return spark.sql(_ROLLED.format(line="rg_cte", text="string"))


@add("op_pipe_syntax", "select o_orderpriority, count(*) as n from orders where o_totalprice > 1000 group by 1")
def _(spark, sf):
    read(spark, sf, "orders").createOrReplaceTempView("rg_pipe")
    return spark.sql("from rg_pipe |> where o_totalprice > 1000 |> aggregate count(*) as n group by o_orderpriority")


@add("op_upsert", """
select o_custkey, case when o_custkey % 3 = 0 then 0 else n end as n from (select o_custkey, count(*) as n from orders group by 1) union all select -1, 1""")
def _(spark, sf):
    """Group counts by key, of which a third is replaced and one key is new; committed twice, counted once."""
    path = shared_dir(spark)
    counts = read(spark, sf, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"))
    tables.upsert(counts, path, ["o_custkey"], "first")
    change = counts.filter("o_custkey % 3 = 0").withColumn("n", F.lit(0).cast("bigint")).union(spark.createDataFrame([(-1, 1)], "o_custkey long, n long"))
    for _ in range(2):
        tables.upsert(change, path, ["o_custkey"], "second")
    return tables.latest(spark, path)


@add("op_udaf", "with t as (select o_custkey, o_orderpriority, count(*) as n from orders group by all) select o_custkey, round(max(n) / sum(n), 6) as conf_x from t group by o_custkey")
def _(spark, sf):
    """Group confidence as an aggregate function of our own; a group is gathered in one call, so it suits groups that fit a task."""

    @F.pandas_udf("double")
    def top_share(y: pd.Series) -> float:
        return float(y.value_counts(normalize=True, dropna=False).iloc[0])

    return read(spark, sf, "orders").groupBy("o_custkey").agg(F.round(top_share("o_orderpriority"), 6).alias("conf_x"))


@add("op_plan_checks", f"select 4 as scans, true as pushed, count(*) as n from ({RETAIL}) where type = 'ECONOMY'")
def _(spark, sf):
    from ..plans import inspect
    from ..sources.views import retail_rule

    d = pairs(in_scope(retail(spark, sf), retail_rule("economy")), retail_rule("economy"))
    scans, pushed = inspect.scan_count(d), any("p_type" in f for f in inspect.pushed_filters(d))
    return d.agg(F.lit(scans).alias("scans"), F.lit(pushed).alias("pushed"), F.count("*").alias("n"))
