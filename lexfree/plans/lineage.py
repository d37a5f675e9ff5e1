"""Cutting lineage by tables in the folder that driver and executors share.

A plan that uses an intermediate result several times would otherwise hold it as often, and plans that build on such plans grow
beyond planning. A written table is planned as one scan, and is there after the loss of an executor."""

from __future__ import annotations

import atexit
import contextlib
import re
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_root(spark: SparkSession) -> str:
    """spark.checkpoint.dir. Where it is unset, a session of one machine takes a folder of its own; a cluster is refused."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root and not re.match(r"local(\[|$)", spark.sparkContext.master):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    return (root or "file:///tmp/checkpoints/lexfree").rstrip("/")


#: Rows of a table that may be broadcast; a longer one is joined by a shuffle.
MOST_BROADCAST = 200_000


def hinted(df: DataFrame) -> DataFrame:
    """df with a hint to broadcast it if a count finds it small enough."""
    return F.broadcast(df) if df.limit(MOST_BROADCAST + 1).count() <= MOST_BROADCAST else df


def delete(spark: SparkSession, path: str) -> None:
    with contextlib.suppress(Exception):  # the session may be gone already
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def cut(df: DataFrame, tag: str = "cut") -> DataFrame:
    """df, written and read again; the table goes when the driver ends."""
    spark = df.sparkSession
    path = f"{shared_root(spark)}/{tag}-{uuid.uuid4().hex[:12]}"
    df.write.parquet(path)
    atexit.register(delete, spark, path)
    return spark.read.schema(df.schema).parquet(path)
