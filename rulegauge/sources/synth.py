"""Synthetic and adversarial relations, generated group by group inside the executors."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import portable, unit


def syn(spark: SparkSession, n: int, z: float, kind: int = 1, groups: int | None = None, seed: int = 1, lo: float = 0.0, hi: float = 1.0) -> DataFrame:
    """gid, pos, x, y, is_winner: Zipf group sizes with exponent z and a drawn confidence per group.

    kind 1: every other row has a consequent of its own; kind 2: the others are
    dealt evenly to floor(1 / C) rivals, none of which passes the winner where
    that is possible.  Sizes are rounded down and the rows left over are groups of
    one, so there are exactly n rows.
    """
    groups = groups or max(1, n // 10)
    g = spark.range(1, groups + 1).select(F.col("id").alias("gid"))
    harmonic = spark.range(1, groups + 1).agg(F.sum(F.pow(F.col("id").cast("double"), F.lit(-z)))).first()[0]
    size = F.floor(n * F.pow(F.col("gid").cast("double"), F.lit(-z)) / harmonic).cast("bigint")
    g = g.withColumn("n_g", size).filter("n_g > 0")
    left = n - (g.agg(F.sum("n_g")).first()[0] or 0)
    g = g.union(spark.range(groups + 1, groups + 1 + left).select("id", F.lit(1).cast("bigint")))
    c = F.lit(lo) + (hi - lo) * unit(portable(seed, "gid"))
    g = g.withColumn("c", c)
    g = g.withColumn("k", F.greatest(F.lit(1), F.round(F.col("c") * F.col("n_g"))).cast("bigint"))
    rivals = F.floor(1 / F.greatest("c", F.lit(1e-9)))
    # enough rivals that each stays below the winner
    rivals = F.greatest(rivals, F.ceil((F.col("n_g") - F.col("k")) / F.greatest(F.col("k") - 1, F.lit(1)))).cast("bigint")
    g = g.withColumn("rivals", F.greatest(F.lit(1), rivals))
    rows = g.select("*", F.explode(F.sequence(F.lit(0), F.col("n_g") - 1)).alias("pos"))
    other = F.col("pos") if kind == 1 else F.col("k") + F.pmod(F.col("pos") - F.col("k"), F.col("rivals"))
    y = F.when(F.col("pos") < F.col("k"), F.lit(0)).otherwise(other)
    return rows.select("gid", "pos", F.col("gid").alias("x"), y.cast("bigint").alias("y"), (F.col("pos") < F.col("k")).alias("is_winner"))


def dealt(line: DataFrame, z: float, kind: int = 1, groups: int = 2000, seed: int = 1) -> DataFrame:
    """x, y: the rows of lineitem dealt by a hash of their key to Zipf-like groups, each with a drawn share of winners.

    Group sizes follow a power law with exponent z (not 1) over ``groups`` groups.
    kind 1 and 2 as in ``syn``.
    """
    h = portable(seed, "l_orderkey", "l_linenumber")
    rows = line.select(h.alias("h")).withColumn("x", F.least(F.lit(groups), F.floor(F.pow(1 + unit(F.col("h")) * F.lit((groups + 1) ** (1 - z) - 1), F.lit(1 / (1 - z))))).cast("bigint"))
    rows = rows.withColumn("c", unit(portable(seed, "x")))
    other = F.col("h") if kind == 1 else F.expr("(h div 1000003) % cast(greatest(1, floor(1 / greatest(c, 1e-9D))) as bigint)")
    return rows.select("x", F.when((F.col("h") % 1000003).cast("double") / F.lit(1000003.0) < F.col("c"), F.lit(0)).otherwise(1 + other).cast("bigint").alias("y"))


def marked(orders: DataFrame, first: str, second: str) -> DataFrame:
    """One group whose consequents are the orders that either condition holds for, once for each."""
    both = F.array(F.expr(first), F.expr(second))
    return orders.select(F.lit(0).cast("bigint").alias("x"), F.col("o_orderkey").alias("y"), F.explode(both).alias("bit")).filter("bit").select("x", "y")


def paired(orders: DataFrame, first: str, second: str) -> DataFrame:
    """A group for each order, that holds both conditions' truth."""
    return orders.select(F.col("o_orderkey").alias("x"), F.explode(F.array(F.expr(first), F.expr(second))).alias("y"))


def as_retail(rows: DataFrame) -> DataFrame:
    """``rows`` of ``syn`` with the attributes of the retail relation: x as type, name, country; y as price, tax, itemid."""
    kinds = F.array(*[F.lit(t) for t in ("ECONOMY", "STANDARD", "PROMO", "MEDIUM", "LARGE", "SMALL")])
    return rows.select(
        "*", F.get(kinds, (F.col("x") % 6).cast("int")).alias("type"), F.concat(F.lit("part "), F.col("x")).alias("name"), F.concat(F.lit("NATION_"), F.col("x") % 25).alias("country"),
        (100 + F.col("y")).alias("price"), (F.col("y") % 9).alias("tax"), (1 + F.col("y") % 5000).alias("itemid"),
    )


def hard(spark: SparkSession, n: int, large_same: bool, pairs_same: bool) -> DataFrame:
    """gid, pos, x, y: one group of n / 2 rows and n / 4 pairs."""
    big = spark.range(n // 2).select(F.lit(0).alias("gid"), F.col("id").alias("pos"), F.lit(0).cast("bigint").alias("x"), (F.lit(0) if large_same else F.col("id")).cast("bigint").alias("y"))
    two = spark.range(n // 2).select((1 + F.floor(F.col("id") / 2)).cast("int").alias("gid"), (F.col("id") % 2).alias("pos"), (1 + F.floor(F.col("id") / 2)).cast("bigint").alias("x"), (F.lit(0) if pairs_same else F.col("id") % 2).cast("bigint").alias("y"))
    return big.union(two)


def hard_confidence(n: int, large_same: bool, pairs_same: bool) -> float:
    return ((n // 2 if large_same else 1) + (n // 2 if pairs_same else n // 4)) / n


def disjoint(spark: SparkSession, a: list[int], b: list[int]) -> DataFrame:
    """One group whose consequents are the places of ones in both bit strings."""
    rows = [(0, i) for s in (a, b) for i, bit in enumerate(s) if bit]
    return spark.createDataFrame([(k, x, y) for k, (x, y) in enumerate(rows)], "pos long, x long, y long")


def hamming(spark: SparkSession, a: list[int], b: list[int]) -> DataFrame:
    """Group i holds the i-th bits of both strings."""
    return spark.createDataFrame([(2 * i + j, i, bit) for i, pair in enumerate(zip(a, b)) for j, bit in enumerate(pair)], "pos long, x long, y long")


def replicated(df: DataFrame, times: int) -> DataFrame:
    """``df`` ``times`` over with ``copy``, for scale runs (copies keep groups, so they grow)."""
    return df.select("*", F.explode(F.sequence(F.lit(0), F.lit(times - 1))).alias("copy"))


def register_source(spark: SparkSession) -> None:
    """Python data source "rule_synthetic": options n, groups, seed; rows are made in the readers."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.n, self.groups, self.seed = int(options.get("n", 1000)), int(options.get("groups", 100)), int(options.get("seed", 1))

        def partitions(self):
            return [InputPartition(i) for i in range(8)]

        def read(self, partition):
            import random

            for i in range(partition.value, self.n, 8):
                rng = random.Random(f"{self.seed}/{i}")
                x = rng.randrange(self.groups)
                yield (i, x, x % 7 if rng.random() < 0.9 else rng.randrange(1000))

    class Synthetic(DataSource):
        @classmethod
        def name(cls):
            return "rule_synthetic"

        def schema(self):
            return "pos long, x long, y long"

        def reader(self, schema):
            return Reader(self.options)

    spark.dataSource.register(Synthetic)
