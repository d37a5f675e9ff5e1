"""From requests to weighted terms: a closed lexicon, then breaks by character statistics. All functions take sets of requests."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.chars import ALL_FUNCTION_WORDS, PARTICLE_RUN, char_array, class_runs, gram_array, words_of


def compounds(requests: DataFrame, keep_function_words: bool = False, lexicon: list[str] | None = None) -> DataFrame:
    """query_id, pos, compound: runs of one script that are neither functional words nor particles and auxiliaries run together.

    The lexicon is a closed list: the built-in one, or any other, such as functional_words finds in a collection that is separated."""
    rows = requests.select("query_id", F.posexplode(class_runs("request")).alias("pos", "compound"))
    return rows if keep_function_words else rows.filter(~F.col("compound").isin(lexicon or ALL_FUNCTION_WORDS) & ~F.col("compound").rlike(PARTICLE_RUN))


def functional_words(words: DataFrame, n_docs: int, share: float = 0.2, most: int = 5000) -> DataFrame:
    """word, df of the words (doc_id, word) that are in this share of the documents or more, at most so many: what a closed lexicon lists, taken
    from separated text instead of a list made by hand."""
    dfs = words.select("doc_id", "word").distinct().groupBy("word").agg(F.count(F.lit(1)).alias("df"))
    return dfs.filter(F.col("df") >= share * n_docs).orderBy(F.desc("df"), "word").limit(most)


def calibrated_threshold(parts: DataFrame, probs: DataFrame, words_a_compound: float = 1.6) -> DataFrame:
    """threshold: the segmentation threshold at which these compounds fall into so many words on average. Break probabilities depend on
    the alphabet, so one fixed threshold cuts a script of few letters to pieces; 1.6 words is what 0.05 gives in a script of thousands."""
    n = parts.agg(F.count(F.lit(1)).alias("n"))  # one row
    values = probs.groupBy("p").agg(F.count(F.lit(1)).alias("gaps")).withColumn("upto", F.sum("gaps").over(Window.orderBy(F.desc("p")).rowsBetween(Window.unboundedPreceding, 0)))
    rows = values.crossJoin(F.broadcast(n)).filter(F.col("upto") > F.lit(words_a_compound - 1) * F.col("n"))
    return rows.agg(F.coalesce(F.max("p"), F.lit(0.0)).alias("threshold"))


def break_probs(parts: DataFrame, edges: DataFrame) -> DataFrame:
    """query_id, pos, compound, i (characters before the gap), p: tail probability before the gap times head probability after it.
    Characters without statistics have 0. edges has a row for each letter of the alphabet, so it is broadcast."""
    chars = parts.select("query_id", "pos", "compound", F.posexplode(char_array("compound")).alias("k", "ch"))
    e = F.broadcast(edges.select("ch", "p_head", "p_tail"))
    own = Window.partitionBy("query_id", "pos").orderBy("k")
    rows = chars.join(e, "ch", "left").withColumn("before", F.lag("p_tail").over(own))
    p = F.coalesce(F.col("before"), F.lit(0.0)) * F.coalesce(F.col("p_head"), F.lit(0.0))
    return rows.filter("k > 0").select("query_id", "pos", "compound", F.col("k").alias("i"), p.alias("p"))


def segment(parts: DataFrame, probs: DataFrame, threshold: float) -> DataFrame:
    """query_id, pos, seg (from 0), word: compounds cut where the probability is over the threshold."""
    cuts = probs.filter(F.col("p") > threshold).groupBy("query_id", "pos").agg(F.sort_array(F.collect_list("i")).alias("cuts"))
    rows = parts.join(cuts, ["query_id", "pos"], "left")
    none = F.array().cast("array<int>")
    edges = F.concat(F.array(F.lit(0)), F.coalesce("cuts", none), F.array(F.length("compound")))
    rows = rows.withColumn("edges", edges)
    words = F.transform(F.sequence(F.lit(0), F.size("edges") - 2), lambda k: F.substring(F.col("compound"), F.get("edges", k) + 1, F.get("edges", k + 1) - F.get("edges", k)))
    return rows.select("query_id", "pos", F.posexplode(words).alias("seg", "word")).filter("word <> ''")


def as_terms(words: DataFrame) -> DataFrame:
    """query_id, term, qf."""
    return words.groupBy("query_id", F.col("word").alias("term")).agg(F.count(F.lit(1)).cast("int").alias("qf"))


def query_terms(requests: DataFrame, edges: DataFrame, threshold: float = 0.05) -> DataFrame:
    parts = compounds(requests)
    return as_terms(segment(parts, break_probs(parts, edges), threshold))


def ngram_terms(requests: DataFrame, n: int) -> DataFrame:
    """Baseline: overlapping n-grams of the compounds; a shorter compound is one term."""
    grams = F.when(F.length("compound") < n, F.array("compound")).otherwise(gram_array("compound", n))
    return as_terms(compounds(requests).select("query_id", F.explode(grams).alias("word")))


def word_terms(truth: DataFrame) -> DataFrame:
    """Baseline: the words as separators show them."""
    return as_terms(truth.select("query_id", "word"))


def separated_terms(texts: DataFrame, col: str) -> DataFrame:
    return as_terms(texts.select("query_id", F.explode(words_of(col)).alias("word")).filter(~F.col("word").isin(ALL_FUNCTION_WORDS)))
