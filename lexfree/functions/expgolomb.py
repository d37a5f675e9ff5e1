"""Exp-Golomb codes of the gaps between a bit slice's documents."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T


def best_parameter(gaps: np.ndarray) -> int:
    """The k of 0..20 with the shortest code."""
    lengths = [int((2 * np.floor(np.log2((gaps >> k) + 1)).astype(np.int64) + 1 + k).sum()) if len(gaps) else 0 for k in range(21)]
    return int(np.argmin(lengths))


def encode(positions: np.ndarray, k: int | None = None) -> bytes:
    """Sorted distinct positions as a count, k and the coded gaps. A value v has its lowest k bits after the Elias-gamma form of
    (v >> k) + 1."""
    positions = np.asarray(positions, dtype=np.int64)
    gaps = np.diff(positions, prepend=-1) - 1
    k = best_parameter(gaps) if k is None else k
    high = (gaps >> k) + 1
    width = np.floor(np.log2(high)).astype(np.int64) + 1 if len(high) else gaps
    total = 2 * width - 1 + k
    ends = np.cumsum(total)
    bits = np.zeros(int(ends[-1]) if len(ends) else 0, np.uint8)
    starts = ends - total
    for b in range(int(width.max()) if len(width) else 0):  # a column of bits of all codes at once
        has = width > b
        bits[starts[has] + width[has] - 1 + (width[has] - 1 - b)] = (high[has] >> b) & 1
    for b in range(k):
        bits[ends - 1 - b] = (gaps >> b) & 1
    return len(positions).to_bytes(4, "big") + bytes([k]) + np.packbits(bits).tobytes()


def decode(data: bytes) -> np.ndarray:
    """Positions of a code. From every bit the next code's place follows without reading what is before it, so the codes' places are found by
    doubling: the first m of them and a table of steps of m codes give the first 2 m. Values are then read a column of bits at a time."""
    n, k = int.from_bytes(data[:4], "big"), data[4]
    bits = np.unpackbits(np.frombuffer(data[5:], np.uint8))
    if not n:
        return np.empty(0, np.int64)
    here = np.arange(len(bits) + 1)
    ones = np.append(np.flatnonzero(bits), len(bits))
    first = ones[np.searchsorted(ones, here)]  # the next set bit from each place
    step = np.minimum(2 * first - here + 1 + k, len(bits))
    at = np.zeros(1, np.int64)
    while len(at) < n:
        at = np.concatenate([at, step[at]])
        step = step[step] if len(at) < n else step
    at = at[:n]
    begin, width = first[at], first[at] - at + 1 + k
    value = np.zeros(n, np.int64)
    for b in range(int(width.max())):
        has = width > b
        value[has] = value[has] << 1 | bits[begin[has] + b]
    return np.cumsum(((value >> k) - 1 << k | value & (1 << k) - 1) + 1) - 1


def positions_of(bitmap: bytes) -> np.ndarray:
    """Set positions of a bitmap whose byte i holds positions 8i to 8i+7, lowest bit first."""
    return np.flatnonzero(np.unpackbits(np.frombuffer(bitmap, np.uint8), bitorder="little"))


def bitmap_of(positions: np.ndarray, size: int = 4096) -> bytes:
    bits = np.zeros(size * 8, np.uint8)
    bits[positions] = 1
    return np.packbits(bits, bitorder="little").tobytes()


@F.pandas_udf(T.ArrayType(T.IntegerType()))
def bitmap_positions(bitmap: pd.Series) -> pd.Series:
    return bitmap.map(lambda b: positions_of(b).astype(np.int32))


@F.pandas_udf(T.BinaryType())
def eg_encode(bitmap: pd.Series) -> pd.Series:
    return bitmap.map(lambda b: encode(positions_of(b)))


@F.pandas_udf(T.BinaryType())
def eg_decode(code: pd.Series) -> pd.Series:
    return code.map(lambda c: bitmap_of(decode(c)))
