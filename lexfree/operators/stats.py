"""Statistics of characters. Every table has a size of the order of the alphabet or of the classes, so results are broadcast; counts
add up, so those of parts of a collection can be merged."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.chars import char_array, char_class, gram_array, letter_table, text_of

#: Characters that are looked at together.
PIECE = 1 << 20


def characters(corpus: DataFrame) -> DataFrame:
    """ord, i (from 0), ch of every character."""
    return corpus.select("ord", F.posexplode(char_array("body")).alias("i", "ch"))


def pairs(corpus: DataFrame) -> DataFrame:
    """ord, i, pair of every adjacent pair."""
    return corpus.select("ord", F.posexplode(gram_array("body", 2)).alias("i", "pair"))


def ngrams(corpus: DataFrame, n: int) -> DataFrame:
    return corpus.select("ord", F.posexplode(gram_array("body", n)).alias("i", "gram"))


def collection_stats(corpus: DataFrame, by: list[str] | None = None) -> DataFrame:
    """n_docs, total_len, avg_len, min_len, max_len; by: and of each combination of these columns, rolled up."""
    length = F.col("len")
    aggs = (F.count(F.lit(1)).alias("n_docs"), F.sum(length).alias("total_len"), (F.sum(length) / F.count(F.lit(1))).alias("avg_len"), F.min(length).alias("min_len"), F.max(length).alias("max_len"))
    return corpus.rollup(*by).agg(*aggs) if by else corpus.agg(*aggs)


def edge_counts(words: DataFrame) -> DataFrame:
    """ch, n, n_head, n_tail over all words. Words are counted before they are taken apart: text has far fewer forms than words."""
    forms = words.groupBy("word").agg(F.count(F.lit(1)).alias("c"))
    chars = forms.select("c", F.length("word").alias("len"), F.posexplode(char_array("word")).alias("i", "ch"))
    head, tail = F.when(F.col("i") == 0, F.col("c")).otherwise(0), F.when(F.col("i") == F.col("len") - 1, F.col("c")).otherwise(0)
    return chars.groupBy("ch").agg(F.sum("c").alias("n"), F.sum(head).alias("n_head"), F.sum(tail).alias("n_tail"))


def text_edge_counts(docs: DataFrame) -> DataFrame:
    """... from texts, whose words are not made: a head is a letter with none before it, a tail one with none after it."""
    letter = letter_table(docs.sparkSession)

    def run(batches):
        inside, sums = np.unpackbits(letter).astype(bool), np.zeros((3, 0x110000), np.int64)
        for b in batches:
            texts, first = b.column(0).to_pylist(), 0
            while first < len(texts):
                end, held = first, 0
                while end < len(texts) and (end == first or held + len(texts[end]) <= PIECE):
                    held, end = held + len(texts[end]), end + 1
                points = np.frombuffer(f" {' '.join(texts[first:end])} ".encode("utf-32-le", "surrogatepass"), np.uint32)
                own = inside[points]
                for total, some in zip(sums, (own[1:-1], own[1:-1] & ~own[:-2], own[1:-1] & ~own[2:])):
                    found = np.bincount(points[1:-1][some])
                    total[: len(found)] += found
                first = end
        some = np.flatnonzero(sums[0])
        yield pa.RecordBatch.from_pydict({"ch": pa.array(list(map(chr, some.tolist())), pa.string()), **{c: pa.array(x[some]) for c, x in zip(("n", "n_head", "n_tail"), sums)}})

    rows = docs.select(F.lower(text_of("text")).alias("text")).mapInArrow(run, "ch string, n bigint, n_head bigint, n_tail bigint")
    return rows.groupBy("ch").agg(F.sum("n").alias("n"), F.sum("n_head").alias("n_head"), F.sum("n_tail").alias("n_tail"))


def with_edges(counts: DataFrame) -> DataFrame:
    """Head and tail probabilities from counts."""
    return counts.select("ch", "n", "n_head", "n_tail", (F.col("n_head") / F.col("n")).alias("p_head"), (F.col("n_tail") / F.col("n")).alias("p_tail"))


def edge_stats(words: DataFrame) -> DataFrame:
    return with_edges(edge_counts(words))


def merge_edge_counts(a: DataFrame, b: DataFrame) -> DataFrame:
    both = a.select("ch", "n", "n_head", "n_tail").union(b.select("ch", "n", "n_head", "n_tail"))
    return both.groupBy("ch").agg(F.sum("n").alias("n"), F.sum("n_head").alias("n_head"), F.sum("n_tail").alias("n_tail"))


def char_counts(corpus: DataFrame) -> DataFrame:
    """ch, m (class), n."""
    return characters(corpus).groupBy("ch").agg(F.count(F.lit(1)).alias("n")).select("ch", char_class("ch").alias("m"), "n")


def pair_counts(corpus: DataFrame) -> DataFrame:
    """pair, c1, c2, m1, m2, n."""
    rows = pairs(corpus).groupBy("pair").agg(F.count(F.lit(1)).alias("n"))
    c1, c2 = F.substring("pair", 1, 1), F.substring("pair", 2, 1)
    return rows.select("pair", c1.alias("c1"), c2.alias("c2"), char_class(c1).alias("m1"), char_class(c2).alias("m2"), "n")


def _share(n: str, *within: str) -> F.Column:
    return F.col(n) / F.sum(n).over(Window.partitionBy(*within))


def char_probs(counts: DataFrame) -> DataFrame:
    """p(c) from char_counts."""
    return counts.select("ch", "m", "n", _share("n").alias("p"))


def class_probs(counts: DataFrame) -> DataFrame:
    """p(m)."""
    return counts.groupBy("m").agg(F.sum("n").alias("n")).select("m", "n", _share("n").alias("p"))


def char_in_class(counts: DataFrame) -> DataFrame:
    """p(c | m)."""
    return counts.select("ch", "m", "n", _share("n", "m").alias("p"))


def class_transitions(pair_table: DataFrame) -> DataFrame:
    """p(m | class before), from pair_counts."""
    return pair_table.groupBy("m1", "m2").agg(F.sum("n").alias("n")).select("m1", "m2", "n", _share("n", "m1").alias("p"))


def char_given_prev(pair_table: DataFrame) -> DataFrame:
    """p(c | class before), measured as it is."""
    return pair_table.groupBy("m1", F.col("c2").alias("ch")).agg(F.sum("n").alias("n")).select("m1", "ch", "n", _share("n", "m1").alias("p"))
