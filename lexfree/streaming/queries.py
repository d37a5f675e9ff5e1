"""Structured Streaming: registration of documents as they come, standing requests, and windows over events.

The registered queries drain the given table as a stream once and return what the sink holds."""

from __future__ import annotations

import atexit
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.chars import char_array, char_class, run_on
from ..operators import signature, stats
from ..plans.lineage import delete, hinted, shared_root
from ..plans.params import DEFAULT_LAYOUT
from ..sources import tables

STREAMING: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}


def _op(name: str, sql: str | None = None):
    def add(f):
        STREAMING[name] = (f, sql)
        return f

    return add


def stream_of(spark: SparkSession, sf_dir: str, name: str, files: int | None = 1) -> DataFrame:
    """A table's files as a stream; new files in its folder would follow.

    files: of one batch; None takes all that are there at once, so that no row is late for a watermark which other files have moved on."""
    schema = tables.read(spark, sf_dir, name).schema
    reader = spark.readStream.schema(schema)
    reader = reader if files is None else reader.option("maxFilesPerTrigger", files)
    path = f"{sf_dir}/{name}.parquet"
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    if where.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(where).isDirectory():
        return reader.parquet(path)
    return reader.option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)


def checkpoint_path(spark: SparkSession, name: str) -> str:
    return f"{shared_root(spark)}/{name}-{uuid.uuid4().hex[:12]}"


def drained(df: DataFrame, mode: str = "complete") -> DataFrame:
    """All that a stream gives once its input is read, from files: a batch that runs again writes its own files again. In mode complete each
    batch holds the whole result and takes the place of the one before it."""
    spark, path = df.sparkSession, checkpoint_path(df.sparkSession, "sink")
    atexit.register(delete, spark, path)

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/rows/{0 if mode == 'complete' else number}")

    df.writeStream.foreachBatch(put).outputMode(mode).option("checkpointLocation", f"{path}/log").trigger(availableNow=True).start().awaitTermination()
    where = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/rows")
    if not where.getFileSystem(spark._jsc.hadoopConfiguration()).exists(where):  # there was no batch
        return spark.createDataFrame([], df.schema)
    return spark.read.schema(df.schema).option("recursiveFileLookup", "true").parquet(f"{path}/rows")


class Registration:
    """Documents registered batch by batch: delta slices, additive statistics and the collection table, each under a folder of its own.

    The code must not change within a generation, so features are placed by hash. A batch that runs again overwrites its own files, and
    readers join the deltas by OR and by sums: each batch counts once."""

    def __init__(self, path: str, layout=DEFAULT_LAYOUT):
        self.path, self.layout = path, layout

    def add(self, batch: DataFrame, number: int) -> None:
        corpus = tables.corpus(batch).persist()
        features = signature.doc_features(corpus, self.layout)
        code = signature.code_hash(features.select("feature").distinct(), self.layout)
        rows = {"corpus": corpus, "slices": signature.slices(signature.doc_bits(features, code)), "edges": stats.edge_counts(tables.spaced_words(batch))}
        for name, df in rows.items():
            df.write.mode("overwrite").parquet(f"{self.path}/{name}/batch={number}")
        corpus.unpersist()

    def start(self, stream: DataFrame, available_now: bool = True):
        w = stream.writeStream.foreachBatch(self.add).option("checkpointLocation", f"{self.path}/_checkpoint")
        return (w.trigger(availableNow=True) if available_now else w.trigger(processingTime="10 seconds")).start()

    def slices(self, spark: SparkSession) -> DataFrame:
        rows = spark.read.parquet(f"{self.path}/slices").groupBy("bucket", "bit").agg(F.bitmap_or_agg("bm").alias("bm"))
        return rows.select("bucket", "bit", "bm", F.bitmap_count("bm").alias("n"))

    def edges(self, spark: SparkSession) -> DataFrame:
        rows = spark.read.parquet(f"{self.path}/edges").groupBy("ch")
        return rows.agg(F.sum("n").alias("n"), F.sum("n_head").alias("n_head"), F.sum("n_tail").alias("n_tail"))


@_op("stream_registration")
def _(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = Registration(checkpoint_path(spark, "registration"))
    r.start(stream_of(spark, sf_dir, "documents")).awaitTermination()
    return r.slices(spark).select("bucket", "bit", "n")


@_op("stream_standing_requests", "SELECT b.item_id AS query_id, d.doc_id FROM documents d JOIN benchmark b ON contains(regexp_replace(lower(d.text), '[^\\p{L}\\p{N}]+', '', 'g'), regexp_replace(lower(b.text), '[^\\p{L}\\p{N}]+', '', 'g'))")
def _(spark: SparkSession, sf_dir: str) -> DataFrame:
    """New documents against fixed requests: a stream joined with a static table of bounded size."""
    asked = tables.read(spark, sf_dir, "benchmark").select(F.col("item_id").alias("query_id"), run_on("text").alias("wanted"))
    docs = stream_of(spark, sf_dir, "documents").select("doc_id", run_on("text").alias("body"))
    return drained(docs.join(hinted(asked), F.contains("body", "wanted")).select("query_id", "doc_id"), "append")


@_op("stream_tumbling", "SELECT time_bucket(INTERVAL 1 HOUR, ts)::TIMESTAMP AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def _(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = stream_of(spark, sf_dir, "events", files=None).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour")
    rows = e.groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drained(rows.select(F.col("window.start").alias("start"), "event_type", "n"))


@_op("stream_sliding", "SELECT (time_bucket(INTERVAL 30 MINUTE, ts) - k * INTERVAL 30 MINUTE)::TIMESTAMP AS start, count(*) AS n FROM events, (VALUES (0), (1)) t(k) GROUP BY ALL")
def _(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = stream_of(spark, sf_dir, "events", files=None).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour")
    return drained(e.groupBy(F.window("ts", "1 hour", "30 minutes")).agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "n"))


@_op("stream_sessions", "SELECT user_id, min(ts)::TIMESTAMP AS start, count(*) AS n FROM (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s")
def _(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = stream_of(spark, sf_dir, "events", files=None).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour")
    rows = e.groupBy("user_id", F.session_window("ts", "2 hours")).agg(F.count(F.lit(1)).alias("n"))
    return drained(rows.select("user_id", F.col("session_window.start").alias("start"), "n"))


@_op("stream_distinct", "SELECT DISTINCT user_id, event_type FROM events")
def _(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = stream_of(spark, sf_dir, "events", files=None).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "3650 days")
    return drained(e.dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type"), "append")


@_op("stream_late_rows", "SELECT time_bucket(INTERVAL 1 HOUR, ts)::TIMESTAMP AS start, count(*) AS n FROM events WHERE time_bucket(INTERVAL 1 HOUR, ts) + INTERVAL 1 HOUR > (SELECT max(ts) FROM events) - INTERVAL 2 DAY GROUP BY ALL")
def _(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of windows that ended before the watermark are dropped: the table's newest row comes first and all old ones last. What a batch
    counts as late is up to the watermark of the batch before it, so one batch lies between."""
    e = tables.read(spark, sf_dir, "events").select(F.col("ts").cast("timestamp").alias("ts"))
    edge = e.agg(F.max("ts").alias("newest"), (F.max("ts") - F.expr("INTERVAL 2 DAYS")).alias("edge"))  # one row
    marked = e.crossJoin(F.broadcast(edge))
    folder = checkpoint_path(spark, "late")
    atexit.register(delete, spark, folder)
    for number, rows in enumerate((marked.filter("ts = newest"), marked.filter("ts >= edge AND ts < newest"), marked.filter("ts < edge"))):
        rows.select("ts").coalesce(1).write.parquet(f"{folder}/{number}")
    stream = spark.readStream.schema(e.schema).option("recursiveFileLookup", "true").option("maxFilesPerTrigger", 1).parquet(folder)
    counted = stream.withWatermark("ts", "2 days").groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    rows = drained(counted.select(F.col("w.start").alias("start"), "n"), "update")
    return rows.groupBy("start").agg(F.max("n").alias("n"))  # a window that a later batch added to comes again


@_op("stream_joined", "SELECT a.event_type, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE GROUP BY a.event_type")
def _(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two streams within a stretch of time: each side's state goes once the other's watermark has passed it."""
    e = stream_of(spark, sf_dir, "events", files=None).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour")
    a, b = e.select("user_id", "event_type", "ts"), e.select(F.col("user_id").alias("other"), F.col("ts").alias("later"))
    near = (F.col("user_id") == F.col("other")) & (F.col("later") > F.col("ts")) & (F.col("later") <= F.col("ts") + F.expr("INTERVAL 30 MINUTES"))
    rows = drained(a.join(b, near).select("event_type"), "append")
    return rows.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@_op("stream_class_counts", "SELECT m, sum(n)::BIGINT AS n FROM t_charcounts GROUP BY m")
def _(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Running character statistics by class."""
    docs = stream_of(spark, sf_dir, "documents").select(F.explode(char_array(run_on("text"))).alias("ch"))
    return drained(docs.groupBy(char_class("ch").alias("m")).agg(F.count(F.lit(1)).alias("n")))


def class_totals(stream: DataFrame) -> DataFrame:
    """The same by a custom stateful operator: each class's state is one number; a row comes out for each batch that changes it."""
    import pandas as pd

    def step(key, batches, state):
        total = state.get[0] if state.exists else 0
        total += sum(int(b["n"].sum()) for b in batches)
        state.update((total,))
        yield pd.DataFrame({"m": [key[0]], "n": [total]})

    rows = stream.select(F.explode(char_array(run_on("text"))).alias("ch")).select(char_class("ch").alias("m"), F.lit(1).cast("bigint").alias("n"))
    return rows.groupBy("m").applyInPandasWithState(step, "m string, n bigint", "n bigint", "update", "NoTimeout")


def answered(spark: SparkSession, sf_dir: str, index, p) -> DataFrame:
    """Rankings for a stream of requests, batch by batch: query_id, doc_id, score, rank."""
    from ..plans.search import search

    path = checkpoint_path(spark, "answers")
    atexit.register(delete, spark, path)

    def answer(batch: DataFrame, number: int) -> None:
        search(tables.requests(batch), index, p).ranking.write.mode("overwrite").parquet(f"{path}/rows/{number}")

    stream_of(spark, sf_dir, "benchmark").writeStream.foreachBatch(answer).option("checkpointLocation", f"{path}/log").trigger(availableNow=True).start().awaitTermination()
    return spark.read.option("recursiveFileLookup", "true").parquet(f"{path}/rows")
