"""Readers and writers of relations."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_text(spark: SparkSession, path: str, kind: str, schema) -> DataFrame:
    """CSV, JSON or ORC with a declared schema: nothing is inferred, so nothing is read twice."""
    reader = spark.read.schema(schema)
    return {"csv": lambda: reader.option("header", True).csv(path), "json": lambda: reader.json(path), "orc": lambda: reader.orc(path), "parquet": lambda: reader.parquet(path)}[kind]()


def write(df: DataFrame, path: str, kind: str = "parquet", partition_by: list[str] | None = None) -> None:
    writer = df.write.mode("overwrite")
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    if kind == "csv":
        writer = writer.option("header", True)
    writer.format(kind).save(path)


def upsert_partitions(df: DataFrame, path: str, partition_by: list[str]) -> None:
    """Replaces the partitions that ``df`` has and leaves the others."""
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(*partition_by).parquet(path)


def _versions(spark: SparkSession, path: str) -> list[str]:
    """Complete versions of an upserted table, oldest first."""
    jvm = spark.sparkContext._jvm
    top = jvm.org.apache.hadoop.fs.Path(path)
    fs = top.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    names = sorted(x.getPath().getName() for x in fs.listStatus(top)) if fs.exists(top) else []
    return [n for n in names if fs.exists(jvm.org.apache.hadoop.fs.Path(f"{path}/{n}/_SUCCESS"))]


def upsert(df: DataFrame, path: str, keys: list[str], commit: str) -> None:
    """Rows of ``df`` replace those of equal ``keys`` and join the others; the same ``commit`` again changes nothing.

    Every commit writes a new version of the table, which counts once it is
    complete, so readers and failed writers never meet half a change.  Keys that
    are null are equal to each other; a key that ``df`` repeats keeps all its rows.
    """
    spark = df.sparkSession
    known = _versions(spark, path)
    if any(n.split("-", 1)[1] == commit for n in known):
        return
    out = df
    if known:
        old, new = spark.read.parquet(f"{path}/{known[-1]}").alias("o"), df.select(*keys).distinct().alias("n")
        same = None
        for k in keys:
            one = F.col(f"o.{k}").eqNullSafe(F.col(f"n.{k}"))
            same = one if same is None else same & one
        out = old.join(new, same, "left_anti").unionByName(df)
    out.write.mode("overwrite").parquet(f"{path}/{len(known):09d}-{commit}")


def latest(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(f"{path}/{_versions(spark, path)[-1]}")


def read_jdbc(spark: SparkSession, url: str, name: str, column: str, low, high, parts: int, **options) -> DataFrame:
    """A table over JDBC, read in ``parts`` ranges of a numeric column."""
    return spark.read.format("jdbc").options(url=url, dbtable=name, partitionColumn=column, lowerBound=str(low), upperBound=str(high), numPartitions=str(parts), **options).load()


def timed(df: DataFrame) -> tuple[float, int]:
    """Seconds and rows of running ``df`` into the no-op sink; rows come from the same run."""
    import time

    from pyspark.sql import Observation

    seen = Observation("rows")
    began = time.perf_counter()
    df.observe(seen, F.count(F.lit(1)).alias("n")).write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began, seen.get["n"]
