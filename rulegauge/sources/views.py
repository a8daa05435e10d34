"""The experiment's relations on the given tables, with planted errors of known amount."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import portable
from ..model import Pattern, Rule
from .tables import read

LINE_ID = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity"]
RETAIL_X, RETAIL_Y = ["type", "name", "country"], ["price", "tax", "itemid"]



def retail(spark: SparkSession, sf_dir: str, errors: int = 92) -> DataFrame:
    """lineitem with its part, supplier and nation; ``errors`` in a thousand rows deviate.

    The dimension joins are left to the planner, which broadcasts sides whose
    size in files is below its threshold and merges the others.
    """
    line = read(spark, sf_dir, "lineitem").select(*LINE_ID, "l_returnflag", "l_shipdate")
    part = read(spark, sf_dir, "part").select("p_partkey", F.col("p_type").alias("type"), F.col("p_name").alias("name"))
    supp = read(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    nation = read(spark, sf_dir, "nation").select("n_nationkey", F.col("n_name").alias("country"), "n_regionkey")
    rows = (
        line.join(part, line.l_partkey == part.p_partkey)
        .join(supp, line.l_suppkey == supp.s_suppkey)
        .join(nation, supp.s_nationkey == nation.n_nationkey)
        .withColumn("h", portable("e", *LINE_ID))
        .withColumn("g", portable("c", "type", "name", "country"))
    )
    dirty = F.col("h") % 1000 < errors
    off = lambda n: F.when(dirty, 1 + F.call_function("div", F.col("h"), F.lit(n)) % 997).otherwise(F.lit(0))
    return rows.select(
        *LINE_ID, "type", "name", "country", "n_regionkey", "l_returnflag", "l_shipdate",
        (100 + F.col("g") % 900 + off(1000)).cast("bigint").alias("price"),
        (F.call_function("div", F.col("g"), F.lit(1000)) % 9).cast("bigint").alias("tax"),
        (1 + F.col("g") % 5000 + off(1_000_000)).cast("bigint").alias("itemid"),
    )


def web(spark: SparkSession, sf_dir: str, errors: int = 120) -> DataFrame:
    """events with a skewed object: event_id, ts, obj, day, hour, size, event_type."""
    e = read(spark, sf_dir, "events")
    h, err = portable("z", "event_id"), portable("e", "event_id")
    obj = F.least(F.lit(10000), F.floor(F.pow((1 + h % 1_000_000_000).cast("double") / 1e9, F.lit(-1.25)))).cast("bigint")
    rows = e.select("event_id", "ts", "event_type", "user_id", obj.alias("obj"), F.day("ts").alias("day"), F.hour("ts").alias("hour"), err.alias("err"))
    off = F.when(F.col("err") % 1000 < errors, 1 + F.call_function("div", F.col("err"), F.lit(1000)) % 997).otherwise(F.lit(0))
    return rows.select("event_id", "ts", "event_type", "user_id", "obj", "day", "hour", (1000 + portable("s", "obj", "day") % 50000 + off).cast("bigint").alias("size"))


def retail_rule(kind: str = "all") -> Rule:
    tableaux = {
        "all": [Pattern()],
        "economy": [Pattern(type="ECONOMY")],
        "third": [Pattern(type="ECONOMY"), Pattern(type="STANDARD")],
        "narrow": [Pattern(type="ECONOMY", country=["NATION_1", "NATION_2"])],
    }
    return Rule(RETAIL_X, RETAIL_Y, tableaux[kind], f"retail_{kind}")


def web_rule(day: int | None = None) -> Rule:
    if day is None:
        return Rule(["obj", "day"], ["size"], [Pattern()], "web_month")
    return Rule(["obj", "day", "hour"], ["size"], [Pattern(day=day)], "web_day")
