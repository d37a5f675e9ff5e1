"""Shared pieces of the training-data operators: scratch tables, row numbers, joins on skewed groups."""

from __future__ import annotations

import atexit
import math
import re
import uuid
from collections.abc import Iterator
from contextlib import contextmanager, suppress

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Groups with at least this share of all rows are told apart as hot; there are at most 1 / share of them.
HOT_SHARE = 1 / 1000
#: Rows that number_rows orders in one place.
ROWS_A_BUCKET = 250_000


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Where it is unset, a session of one machine takes a folder of
    its own, and a cluster is refused, since its machines share no local folder."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root and not re.match(r"local(\[|$)", spark.sparkContext.master):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    return (root or "file:///tmp/checkpoints/lexfree").rstrip("/")


def delete_path(spark: SparkSession, path: str) -> None:
    jvm = spark._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


class Scratch:
    """Tables written to the shared folder: they cut lineage and outlive executors.

    `drop` removes a table that nothing reads any more, `close` all of them; what is left goes when the driver ends."""

    _open: list[Scratch] = []

    def __init__(self, spark: SparkSession, tag: str):
        self.spark, self.base = spark, f"{shared_root(spark)}/{tag}-{uuid.uuid4().hex[:12]}"
        atexit.register(self.close)
        Scratch._open.append(self)

    def path(self, name: str) -> str:
        return f"{self.base}/{name}"

    def save(self, df: DataFrame, name: str) -> DataFrame:
        df.write.mode("overwrite").parquet(self.path(name))
        return self.spark.read.schema(df.schema).parquet(self.path(name))

    def drop(self, *names: str) -> None:
        for name in names:
            delete_path(self.spark, self.path(name))

    def close(self) -> None:
        try:
            delete_path(self.spark, self.base)
        except Exception:  # the session may be gone already
            pass
        atexit.unregister(self.close)
        if self in Scratch._open:
            Scratch._open.remove(self)


@contextmanager
def collected(into: list[Scratch]) -> Iterator[None]:
    """Adds the Scratch objects that are made meanwhile to a list, whose owner closes them once their tables are no longer read."""
    before = set(map(id, Scratch._open))
    yield
    into += [s for s in Scratch._open if id(s) not in before]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def spread(df: DataFrame) -> DataFrame:
    """Deals rows out where the scan has fewer splits than there are cores (a small file of one row group). The splits of a plain scan are
    known without a job; a plan with a shuffle is dealt out already, and asking for its partitions would run it."""
    n, plan = df.sparkSession.sparkContext.defaultParallelism, df._jdf.queryExecution().executedPlan()
    shuffled = "Exchange" in plan.toString()
    return df if shuffled or plan.execute().getNumPartitions() >= n else df.repartition(n)


def held_out(doc_id: Column | str) -> Column:
    """True for the fifth of the ids that no label is learned from."""
    doc_id = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def unit_hash(*cols: Column) -> Column:
    """Uniform double in [0, 1) from 52 bits of an md5 digest of the text forms; the same value in other SQL engines."""
    text = F.concat_ws("|", *[F.coalesce(c.cast("string"), F.lit("")) for c in cols])
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 13), 16, 10).cast("bigint") / F.lit(float(2**52))


def number_rows(df: DataFrame, key: Column, order: list[Column], name: str, within: list[str] | None = None, rows: int = 0, weight: Column | None = None) -> DataFrame:
    """Adds the gapless row number from 0 (for each value of `within`, columns of few values) by (hash bucket of key, order); with a
    weight, the sum of the weights before the row.

    There is a bucket for each ROWS_A_BUCKET of `rows` (about how many rows df has), 1024 at least. Sums of the buckets (at 10^11 rows
    some 400,000 for each value of `within`, ten megabytes, so safe to broadcast) give each bucket's first number; a window inside the bucket
    does the rest. No task sees more than its buckets, and the numbers depend on the rows alone. The key should tell rows apart, so
    that only equal rows share more than a bucket's part."""
    within, buckets = within or [], max(1024, 1 << (max(rows, 1) // ROWS_A_BUCKET).bit_length())
    weight = F.lit(1).cast("bigint") if weight is None else weight
    df = df.withColumn("_bucket", F.pmod(F.xxhash64(key), F.lit(buckets)).cast("int"))
    sums = df.groupBy(*within, "_bucket").agg(F.sum(weight).alias("_n"))
    before = lambda c, w: F.coalesce(F.sum(c).over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0).cast("bigint"))
    firsts = sums.select(*within, "_bucket", before("_n", Window.partitionBy(*within).orderBy("_bucket")).alias("_first"))
    own = before(weight, Window.partitionBy(*within, "_bucket").orderBy(*order))
    out = df.withColumn("_before", own).join(F.broadcast(firsts), [*within, "_bucket"])
    return out.withColumn(name, F.col("_first") + F.col("_before")).drop("_bucket", "_before", "_first")


def join_groups(rows: DataFrame, groups: DataFrame, key: str, size: str, spread_by: Column, most: int = 2000) -> DataFrame:
    """Left join of rows with one row for each group on a string key, whatever the sizes of the groups. groups: a written table.

    `size` counts a group's rows. Up to `most` groups are broadcast. Beyond it, groups with a thousandth of all rows or more, of which
    there can be a thousand at most, are broadcast, and only the rest, with small groups alone, is joined by a shuffle, in which rows
    already served get keys of their own."""
    n, total = groups.agg(F.count(F.lit(1)), F.coalesce(F.sum(size), F.lit(0))).first()
    if n <= most:
        return rows.join(F.broadcast(groups.drop(size)), key, "left")
    limit = max(1, math.ceil(total * HOT_SHARE))
    fields = [c for c in groups.columns if c not in (key, size)]
    pack = F.struct(*fields)
    hot = groups.filter(F.col(size) >= limit).select(F.col(key).alias("_hk"), pack.alias("_hot"))
    cold = groups.filter(F.col(size) < limit).select(F.col(key).alias("_ck"), pack.alias("_cold"))
    rows = rows.join(F.broadcast(hot), F.col(key) == F.col("_hk"), "left").drop("_hk")
    own = F.when(F.col("_hot").isNull() & F.col(key).isNotNull(), F.col(key)).otherwise(F.concat(F.lit("#"), F.xxhash64(spread_by).cast("string")))
    rows = rows.withColumn("_ck2", own).join(cold, F.col("_ck2") == F.col("_ck"), "left")
    found = F.coalesce("_hot", "_cold")
    return rows.withColumns({f: found[f] for f in fields}).drop("_hot", "_cold", "_ck", "_ck2")


def release() -> None:
    """Gives memory that a finished task has freed back to the system: Python workers live on, idle beside the executor's own memory."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    with suppress(OSError, AttributeError):  # other C libraries than glibc
        ctypes.CDLL(None).malloc_trim(0)


def slices(batch, text_at: int, most_rows: int = 256, most_bytes: int = 4 << 20):
    """Row ranges (from, to) of an Arrow batch with bounded text in each; a longer text has a range of its own."""
    import pyarrow.compute as pc

    sizes = pc.fill_null(pc.binary_length(batch.column(text_at)), 0).to_pylist()
    start, held = 0, 0
    for i, n in enumerate(sizes):
        if i > start and (held + n > most_bytes or i - start >= most_rows):
            yield start, i
            start, held = i, 0
        held += n
    if start < len(sizes):
        yield start, len(sizes)
