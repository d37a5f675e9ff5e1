"""Document frequencies: counted in the texts, taken from the signature file, or estimated from character statistics."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.chars import char_array, char_class


def df_exact(tfs: DataFrame) -> DataFrame:
    """term, df from term frequencies (term, ord, tf) of all hits."""
    return tfs.groupBy("term").agg(F.count_if(F.col("tf") > 0).alias("df"))


def df_signature(hits: DataFrame) -> DataFrame:
    """term, df: documents that the signature file takes to hold the term, false drops included."""
    return hits.groupBy("term").agg(F.count(F.lit(1)).alias("df"))


def df_from_bitmaps(bitmaps: DataFrame) -> DataFrame:
    """The same without unpacking the bitmaps."""
    return bitmaps.groupBy("term").agg(F.sum(F.bitmap_count("bm")).alias("df"))


def occurrence_probability(terms: DataFrame, chars: DataFrame, given_prev: DataFrame, class_p: DataFrame, in_class: DataFrame, transitions: DataFrame, form: str = "factored") -> DataFrame:
    """term, ln_p: log of the probability that text goes on with the term at a place, from the class of the character before each of
    its characters. form: `direct` uses the measured p(c | class before); `factored` uses p(c | class) p(class | class before). A character or
    transition that the collection lacks gives probability 0 (null). All statistics have the size of the alphabet: they are broadcast."""
    rows = terms.select("term").distinct().select("term", F.posexplode(char_array("term")).alias("i", "ch"))
    rows = rows.withColumn("m", char_class("ch"))
    prev = rows.select(F.col("term").alias("t2"), (F.col("i") + 1).alias("i2"), F.col("m").alias("m1"))
    rows = rows.join(prev, (F.col("term") == F.col("t2")) & (F.col("i") == F.col("i2")), "left")
    b = F.broadcast
    if form == "direct":
        first = b(chars.select(F.col("ch").alias("c1"), F.col("p").alias("p1")))
        later = b(given_prev.select(F.col("m1").alias("gm"), F.col("ch").alias("gc"), F.col("p").alias("p2")))
        rows = rows.join(first, F.col("ch") == F.col("c1"), "left").join(later, (F.col("m1") == F.col("gm")) & (F.col("ch") == F.col("gc")), "left")
        ln = F.when(F.col("i") == 0, F.log("p1")).otherwise(F.log("p2"))
    else:
        c = b(in_class.select(F.col("ch").alias("ic"), F.col("p").alias("pc")))
        m = b(class_p.select(F.col("m").alias("im"), F.col("p").alias("pm")))
        t = b(transitions.select(F.col("m1").alias("t1"), F.col("m2").alias("t2b"), F.col("p").alias("pt")))
        rows = rows.join(c, F.col("ch") == F.col("ic"), "left").join(m, F.col("m") == F.col("im"), "left").join(t, (F.col("m1") == F.col("t1")) & (F.col("m") == F.col("t2b")), "left")
        ln = F.when(F.col("i") == 0, F.log("pc") + F.log("pm")).otherwise(F.log("pc") + F.log("pt"))
    rows = rows.withColumn("ln", ln)
    total = F.sum(F.round(F.col("ln"), 12).cast("decimal(30,12)")).cast("double")  # decimals add up alike in any order
    return rows.groupBy("term").agg(F.when(F.count("ln") == F.count(F.lit(1)), total).alias("ln_p"))


def df_estimate(probabilities: DataFrame, coll: DataFrame, scale: str = "count") -> DataFrame:
    """term, df as a double in [1, N]. scale: `count` is N times the expected occurrences in a document, `printed` those alone, `poisson` N times
    the probability of one or more. coll has one row."""
    rows = probabilities.crossJoin(F.broadcast(coll.select("n_docs", "avg_len")))
    expected = F.col("avg_len") * F.coalesce(F.exp("ln_p"), F.lit(0.0))
    raw = {"count": F.col("n_docs") * expected, "printed": expected, "poisson": F.col("n_docs") * (1 - F.exp(-expected))}[scale]
    return rows.select("term", F.least(F.greatest(raw, F.lit(1.0)), F.col("n_docs").cast("double")).alias("df"))


def df_error(estimate: DataFrame, measured: DataFrame) -> DataFrame:
    """term, ln of estimate over measured document frequency (of 1 at least)."""
    m = measured.select("term", F.greatest("df", F.lit(1)).alias("real"))
    return estimate.join(m, "term").select("term", F.round(F.log(F.col("df") / F.col("real")), 6).alias("log_ratio"))
