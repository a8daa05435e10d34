"""Results that later steps read again: written once, to storage every executor sees."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession, what: str = "kept") -> str:
    """A fresh folder below ``spark.checkpoint.dir``, which all executors see.

    Where that is unset, a session on one machine (tests) gets a temporary
    folder; on a cluster executors would write to disks of their own, so that is
    an error.
    """
    top = spark.conf.get("spark.checkpoint.dir", None)
    if not top:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        if found.isDefined():
            top = found.get()
        elif re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            top = tempfile.mkdtemp(prefix="rulegauge-")
            spark.sparkContext.setCheckpointDir(top)
        else:
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return f"{top.rstrip('/')}/{what}-{uuid.uuid4().hex}"


def keep(df: DataFrame, path: str | None = None) -> DataFrame:
    """Writes ``df`` (a sample or a summary) and reads it back."""
    path = path or shared_dir(df.sparkSession)
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def drop(spark: SparkSession, path: str) -> None:
    """Deletes a folder that no later step reads."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
