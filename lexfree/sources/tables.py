"""The given tables, and the collections and request sets that are made of them."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.chars import ALL_FUNCTION_WORDS, run_on, text_of, words_of

DOCUMENTS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
BENCHMARK = "item_id bigint, text string"


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table by name. Only the columns that a query uses reach the scan."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def dealt(df: DataFrame) -> DataFrame:
    """Rows of a small file of one row group over all cores; a scan with enough splits stays as it is."""
    n, plan = df.sparkSession.sparkContext.defaultParallelism, df._jdf.queryExecution().executedPlan()
    # a plan with a shuffle is dealt out already, and asking for its partitions would run it
    return df if "Exchange" in plan.toString() or plan.execute().getNumPartitions() >= n else df.repartition(n)


def corpus(docs: DataFrame, view: str = "runon", keep_spaced: bool = False) -> DataFrame:
    """doc_id, ord (from 1), body, len, lang, source of docs. view: runon (no separators) or spaced (lower case only); keep_spaced: and
    spaced, the separated view beside the body. doc_id must be unique, not null, and from 0; `numbered` makes it so."""
    body = run_on("text") if view == "runon" else F.lower(text_of("text"))
    own = [F.lower(text_of("text")).alias("spaced")] * keep_spaced
    rows = docs.select("doc_id", (F.col("doc_id") + 1).alias("ord"), body.alias("body"), "lang", "source", *own)
    return rows.select("doc_id", "ord", "body", F.length("body").alias("len"), "lang", "source", *["spaced"] * keep_spaced)


def numbered(docs: DataFrame, key: str = "doc_id", buckets: int = 4096) -> DataFrame:
    """docs under dense ids from 0, for collections whose ids are sparse, null, repeated or no numbers: key becomes given_id, and doc_id
    the row's number by (hash bucket of id and text; id, text). Counts of the buckets, a table of that size, are all that is broadcast."""
    text = text_of("text")
    rows = docs.withColumnRenamed(key, "given_id").drop("doc_id").withColumn("_bucket", F.pmod(F.xxhash64("given_id", text), F.lit(buckets)))
    counts = rows.groupBy("_bucket").agg(F.count(F.lit(1)).alias("_n"))
    first = F.coalesce(F.sum("_n").over(Window.orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    own = F.row_number().over(Window.partitionBy("_bucket").orderBy("given_id", F.xxhash64(text))) - 1
    rows = rows.withColumn("_own", own).join(F.broadcast(counts.select("_bucket", first.alias("_first"))), "_bucket")
    return rows.withColumn("doc_id", (F.col("_first") + F.col("_own")).cast("bigint")).drop("_bucket", "_own", "_first")


def spaced_words(docs: DataFrame) -> DataFrame:
    """doc_id, pos, word of separated text."""
    return docs.select("doc_id", F.posexplode(words_of("text")).alias("pos", "word"))


def content_words(col: str | Column, most: int = 6, least: int = 4) -> Column:
    """The first words of a text that are not functional and not short."""
    words = F.filter(words_of(col), lambda w: (F.length(w) >= least) & ~w.isin(ALL_FUNCTION_WORDS))
    return F.slice(words, 1, most)


def glued(words: Column) -> Column:
    """Neighbouring words run together in twos: compounds whose parts are known."""
    pairs = F.transform(F.sequence(F.lit(1), F.greatest(F.size(words), F.lit(1)), F.lit(2)), lambda i: F.concat(F.coalesce(F.get(words, i - 1), F.lit("")), F.coalesce(F.get(words, i), F.lit(""))))
    return F.filter(pairs, lambda w: w != "")


def requests(benchmark: DataFrame) -> DataFrame:
    """query_id and request: up to three compounds of six words of each benchmark passage."""
    words = content_words("text")
    return benchmark.select(F.col("item_id").alias("query_id"), F.concat_ws(" ", glued(words)).alias("request"))


def request_truth(benchmark: DataFrame) -> DataFrame:
    """query_id, pos, word: the words before they were run together."""
    return benchmark.select(F.col("item_id").alias("query_id"), F.posexplode(content_words("text")).alias("pos", "word"))


def true_breaks(benchmark: DataFrame) -> DataFrame:
    """query_id, pos (of the compound), i (characters before the break)."""
    w = F.col("w")
    at = F.sequence(F.lit(1), F.greatest(F.size(w), F.lit(1)), F.lit(2))
    rows = benchmark.select(F.col("item_id").alias("query_id"), content_words("text").alias("w")).select("query_id", "w", F.posexplode(at).alias("pos", "k"))
    return rows.filter(F.col("k") < F.size("w")).select("query_id", "pos", F.length(F.get(w, F.col("k") - 1)).alias("i"))


def conversation_requests(conversations: DataFrame) -> DataFrame:
    """Requests from the turns of users: query_id numbers the conversations' turns."""
    own = conversations.filter(F.col("role") == "user")
    words = content_words("text")
    rows = own.select((F.col("conv_id") * 1000 + F.col("turn")).alias("query_id"), F.concat_ws(" ", glued(words)).alias("request"))
    return rows.filter(F.col("request") != "")


def qrels(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """query_id, doc_id, grade: documents that hold a passage word for word.

    A passage's inner words, between its first blank and its last, stand as they are in a text that holds it, so a text is searched only for
    the passages whose inner words it has. Benchmarks are a small table of fixed size, which goes to every task."""
    passages = [(q, p, frozenset(p.split(" ")[1:-1])) for q, p in benchmark.select("item_id", "text").collect() if p is not None]

    def run(batches):
        for b in batches:
            found = []
            for doc_id, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                words = set(text.split(" "))
                found += [(q, doc_id) for q, p, inner in passages if inner <= words and p in text]
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in found], pa.int64()) for i in (0, 1)], names=["query_id", "doc_id"])

    rows = docs.filter("text is not null").select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(run, "query_id bigint, doc_id bigint")
    return rows.select("query_id", "doc_id", F.lit(1).alias("grade"))


def page_text(html: str | Column = "html") -> Column:
    """Visible text of a page: scripts, styles, comments and tags become blanks."""
    html = text_of(html)
    gone = F.regexp_replace(html, r"(?is)<script\b.*?</script>|<style\b.*?</style>|<!--.*?-->", " ")
    return F.trim(F.regexp_replace(F.regexp_replace(gone, r"<[^>]*>", " "), r"\s+", " "))


def pages_as_documents(pages: DataFrame) -> DataFrame:
    return pages.select(F.col("page_id").alias("doc_id"), page_text().alias("text"), F.lit("").alias("lang"), F.lit("pages").alias("source"))


def parts_as_documents(part: DataFrame) -> DataFrame:
    return part.select(F.col("p_partkey").alias("doc_id"), F.col("p_name").alias("text"), F.lit("en").alias("lang"), F.lit("part").alias("source"))


def first_rank(*order: Column) -> Column:
    return F.row_number().over(Window.orderBy(*order))
