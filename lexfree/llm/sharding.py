"""Sharding by a pseudorandom permutation of global row numbers."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import number_rows

MASK = np.uint64(0xFFFFFFFFFFFFFFFF)


def _mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every bit of the input moves every bit of the output."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


class Feistel:
    """A permutation of 0..n-1 that needs no table: a balanced Feistel network on the next even number of bits,
    walked along its cycle until the value is inside the range again (under four steps on average)."""

    def __init__(self, n: int, seed: int = 0, rounds: int = 6):
        self.n, bits = n, max(2, (max(n - 1, 1)).bit_length())
        self.half = np.uint64((bits + 1) // 2)
        self.low = np.uint64((1 << int(self.half)) - 1)
        self.keys = _mix(np.arange(1, rounds + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) ^ np.uint64(seed & (2**64 - 1)))

    def _f(self, x: np.ndarray, key: np.uint64) -> np.ndarray:
        return _mix(x ^ key) & self.low

    def _forward(self, x: np.ndarray) -> np.ndarray:
        a, b = x >> self.half, x & self.low
        for key in self.keys:
            a, b = b, a ^ self._f(b, key)
        return (a << self.half) | b

    def _backward(self, x: np.ndarray) -> np.ndarray:
        a, b = x >> self.half, x & self.low
        for key in self.keys[::-1]:
            a, b = b ^ self._f(a, key), a
        return (a << self.half) | b

    def _walk(self, x, step) -> np.ndarray:
        y = step(np.asarray(x, dtype=np.uint64))
        while (out := y >= np.uint64(self.n)).any():
            y[out] = step(y[out])
        return y.astype(np.int64)

    def place(self, row) -> np.ndarray:
        """Row numbers to places in the shuffled order."""
        return self._walk(row, self._forward) if len(row) else np.zeros(0, np.int64)

    def row(self, place) -> np.ndarray:
        """Places back to row numbers."""
        return self._walk(place, self._backward) if len(place) else np.zeros(0, np.int64)


def shard_and_slot(row_number, n_rows: int, n_shards: int, seed: int = 0):
    """Where a row goes, from its number alone."""
    place = Feistel(n_rows, seed).place(row_number)
    return place % n_shards, place // n_shards


def assign_shards(docs: DataFrame, n_shards: int = 8, seed: int = 20, keep: list[str] | None = None) -> DataFrame:
    """Every row of docs (doc_id, text) with its shard and slot under the law `rows`: shard sizes differ by one at most.

    Rows are numbered by (hash bucket of doc_id, checksum and size of the text; then these), so the shuffle is the same on each run and layout.
    A null text is empty; rows with a null id are numbered by their text's checksum. Repeated rows get places of their own, dealt
    among them in any order (they are equal). An empty table gives no rows. Columns besides doc_id and text are left out unless
    named in keep; names that clash with the result's are not kept."""
    text = F.coalesce(F.col("text"), F.lit(""))
    out = ["size", "text_crc32", "law", "shard", "slot", "grown_shard", "row_number"]
    extra = [c for c in keep or [] if c not in ("doc_id", "text", *out)]
    rows = docs.select("doc_id", (F.octet_length(text) + 1).cast("bigint").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), *extra)
    n, key = docs.count(), F.struct("doc_id", "text_crc32", "size")
    rows = number_rows(rows, key, [F.col("doc_id"), F.col("text_crc32"), F.col("size")], "row_number", rows=n)

    @F.pandas_udf("bigint")
    def place(number: pd.Series) -> pd.Series:
        return pd.Series(Feistel(max(n, 1), seed).place(number.to_numpy()))

    rows = rows.withColumn("_place", place("row_number"))
    return rows.select(
        "doc_id", "size", "text_crc32", F.lit("rows").alias("law"), (F.col("_place") % n_shards).cast("int").alias("shard"),
        F.floor(F.col("_place") / F.lit(n_shards)).cast("bigint").alias("slot"), F.lit(None).cast("int").alias("grown_shard"), "row_number", *extra,
    )
