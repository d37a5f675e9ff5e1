"""Faces of the segmentation for ad-hoc use: an Arrow UDF, a table function, SQL names, and grouped aggregates."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .expgolomb import encode


def cut_word(word: str, head: dict[str, float], tail: dict[str, float], threshold: float) -> list[tuple[str, int, float]]:
    """Parts of a word with their starts and the probability of the break before each (0 for the first)."""
    out, start, before = [], 0, 0.0
    for i in range(1, len(word)):
        p = tail.get(word[i - 1], 0.0) * head.get(word[i], 0.0)
        if p > threshold:
            out.append((word[start:i], start, before))
            start, before = i, p
    return [*out, (word[start:], start, before)] if word else []


def _edges(edges: DataFrame) -> tuple[dict[str, float], dict[str, float]]:
    rows = edges.select("ch", "p_head", "p_tail").collect()  # a row for each letter of the alphabet
    return {r["ch"]: r["p_head"] for r in rows}, {r["ch"]: r["p_tail"] for r in rows}


def segment_udf(edges: DataFrame, threshold: float):
    """string -> array of parts."""
    head, tail = _edges(edges)

    @F.pandas_udf("array<string>")
    def segment(words: pd.Series) -> pd.Series:
        return words.map(lambda w: [x[0] for x in cut_word(w or "", head, tail, threshold)])

    return segment


def segments_udtf(edges: DataFrame, threshold: float):
    """Table function: word, start, break_prob of each part of a text's words; for LATERAL joins."""
    head, tail = _edges(edges)

    @F.udtf(returnType="word string, start int, break_prob double")
    class Segments:
        def eval(self, text: str):
            for w in (text or "").split():
                for part, start, p in cut_word(w, head, tail, threshold):
                    yield part, start, float(p)

    return Segments


def register_sql(spark: SparkSession, edges: DataFrame, threshold: float = 0.05) -> None:
    """Names for SQL: segment(word) and segments(text)."""
    spark.udf.register("segment", segment_udf(edges, threshold))
    spark.udtf.register("segments", segments_udtf(edges, threshold))


@F.pandas_udf(T.BinaryType())
def slice_of(positions: pd.Series) -> bytes:
    """Grouped aggregate: the Exp-Golomb code of a group's positions (of one bucket, so 32,768 at most)."""
    return encode(np.unique(positions.to_numpy()))


def kth_largest(k: int):
    """Grouped aggregate: the k-th greatest value of a group; null in a smaller one."""

    @F.pandas_udf("double")
    def pick(values: pd.Series) -> float:
        return None if len(values) < k else float(np.partition(values.to_numpy(float), -k)[-k])

    return pick
