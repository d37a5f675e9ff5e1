"""Quality classifier: random Fourier features of document statistics, ridge scores, isotonic calibration."""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, held_out, release, slices, spread

#: Labelled rows that the classifier is fitted on, at most (about; drawn by a hash of the id).
FIT_ROWS = 20_000
FEATURES = 256

_KIND = np.zeros(256, np.int64)  # of a byte: 0 letter or other, 1 capital, 2 digit, 3 space, 4 sentence mark, 5 other ASCII sign, 6 beyond ASCII
_KIND[[*range(65, 91)]] = 1
_KIND[[*range(48, 58)]] = 2
_KIND[[9, 10, 11, 12, 13, 32]] = 3
_KIND[[*b".,;:'\"?()-"]] = 4
_KIND[[c for c in range(33, 127) if not chr(c).isalnum() and chr(c) not in ".,;:'\"?()-"]] = 5
_KIND[128:] = 6


def statistics(text: str) -> list[float]:
    """What the classifier knows of a text: figures that do not depend on its language's words."""
    raw = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
    words = text.split()
    n, m = max(1, len(raw)), max(1, len(words))
    kinds = np.bincount(_KIND[raw], minlength=7) / n
    letters = np.bincount(raw, minlength=256)
    p = letters[letters > 0] / n
    lines = text.split("\n")
    same = sum(a == b for a, b in zip(words, words[1:])) / m
    signs = letters[[c for c in range(33, 127) if _KIND[c] == 5]].max(initial=0) / n
    upper = sum(1 for c in text if c.isupper()) / n
    seconds = len(set(zip(words, words[1:]))) / m
    return [
        math.log1p(len(raw)), math.log1p(len(words)), len(raw) / m / 10, len(set(words)) / m, seconds, same, 1 - len(set(lines)) / len(lines), math.log1p(len(lines)),
        upper, *kinds[2:].tolist(), signs, float(-(p * np.log(p)).sum()) if len(raw) else 0.0,
    ]


N_STATISTICS = 16


def statistics_of(batch, at: int) -> np.ndarray:
    """statistics of the texts in a column of an Arrow batch, a bounded part of it at a time; a null text is empty."""
    out = [np.asarray([statistics(x or "") for x in batch.column(at).slice(i, j - i).to_pylist()]) for i, j in slices(batch, at)]
    return np.concatenate(out) if out else np.zeros((0, N_STATISTICS))


def with_statistics(rows: DataFrame) -> DataFrame:
    """doc_id, y and stats of rows (doc_id, text, y)."""
    import pyarrow as pa

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(list(statistics_of(b, 1)), pa.list_(pa.float64()))], names=["doc_id", "y", "stats"])

    return rows.select("doc_id", "text", "y").mapInArrow(measure, "doc_id bigint, y double, stats array<double>")


@dataclass(frozen=True)
class FourierFeatures:
    """cos(W x + b): their inner products approximate a Gaussian kernel of this width over the scaled statistics."""

    mean: np.ndarray
    scale: np.ndarray
    width: float = 4.0
    features: int = FEATURES
    seed: int = 9

    def __call__(self, stats: np.ndarray) -> np.ndarray:
        rng = np.random.default_rng(self.seed)
        x = np.clip((stats - self.mean) / self.scale, -8, 8)
        w = rng.normal(size=(len(self.mean), self.features)) / self.width
        z = math.sqrt(2 / self.features) * np.cos(x @ w + rng.uniform(0, 2 * math.pi, self.features))
        return np.hstack([z, np.ones((len(z), 1))])


def isotonic(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Least-squares non-decreasing fit of y on x, pooled: the blocks' mean x and value."""
    order = np.argsort(x, kind="stable")
    blocks: list[list[float]] = []  # sum of y, count, sum of x
    for a, b in zip(x[order], y[order], strict=True):
        blocks.append([b, 1.0, a])
        while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]:
            s, n, t = blocks.pop()
            blocks[-1][0] += s
            blocks[-1][1] += n
            blocks[-1][2] += t
    return np.array([t / n for _, n, t in blocks]), np.array([s / n for s, n, _ in blocks])


@dataclass(frozen=True)
class QualityModel:
    features: FourierFeatures | None
    weights: np.ndarray | None
    knots: np.ndarray | None
    values: np.ndarray | None
    prior: float = 0.5

    def score(self, stats: np.ndarray) -> np.ndarray:
        """In [0, 1]; within a step of the calibration the ridge score still tells rows apart."""
        if self.features is None:
            return np.full(len(stats), self.prior)
        raw = self.features(stats) @ self.weights
        fit = np.interp(raw, self.knots, self.values)
        return np.clip(0.98 * fit + 0.02 / (1 + np.exp(-4 * (raw - 0.5))), 0.0, 1.0)


def fit(docs: DataFrame, labels: DataFrame, label: str = "quality", fit_rows: int = FIT_ROWS, ridge: float = 1e-3) -> QualityModel:
    """Learns from labels (doc_id, label) of docs (doc_id, text) that are not held out; the texts of one id count as one, the least.

    Normal equations are summed on the partitions, in two folds; each fold is calibrated with the weights of the other, the model has the
    weights of both. Without labels of both kinds the score is their mean, or a half."""
    named = labels.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col(label).cast("double").alias("y"))
    named = named.filter(F.col("doc_id").isNotNull() & F.col("y").isin(0.0, 1.0) & ~held_out("doc_id")).groupBy("doc_id").agg(F.max("y").alias("y"))
    n, mean = named.agg(F.count(F.lit(1)), F.avg("y")).first()
    if not n:
        return QualityModel(None, None, None, None)
    draw = F.pmod(F.xxhash64("doc_id", F.lit(91)), F.lit(1 << 30)) < int(min(1.0, fit_rows / n) * (1 << 30))
    # the draw has about fit_rows ids, whatever the size of the tables: small enough to broadcast and to calibrate on in one place
    drawn = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(named.filter(draw)), "doc_id")
    scratch = Scratch(docs.sparkSession, "quality")
    sample = scratch.save(with_statistics(spread(drawn.groupBy("doc_id").agg(F.min("text").alias("text"), F.max("y").alias("y")))), "sample")
    try:
        moments = sample.select(F.posexplode("stats").alias("i", "v")).groupBy("i").agg(F.avg("v"), F.stddev_pop("v")).collect()
        if not moments or mean in (0.0, 1.0):
            return QualityModel(None, None, None, None, float(mean))
        m, s = np.zeros(len(moments)), np.ones(len(moments))
        for i, a, b in moments:
            m[i], s[i] = a, max(b or 0.0, 1e-6)
        features = FourierFeatures(m, s)

        def sums(batches):
            import pyarrow as pa

            a = np.zeros((2, features.features + 1, features.features + 1))
            b = np.zeros((2, features.features + 1))
            for batch in batches:
                if not batch.num_rows:
                    continue
                z, y = features(np.asarray(batch.column("stats").to_pylist())), batch.column("y").to_numpy()
                fold = np.asarray(batch.column("doc_id").to_numpy()) // 7 % 2
                for f in (0, 1):
                    a[f] += z[fold == f].T @ z[fold == f]
                    b[f] += z[fold == f].T @ y[fold == f]
            yield pa.RecordBatch.from_arrays([pa.array([a.tobytes()]), pa.array([b.tobytes()])], names=["a", "b"])

        parts = sample.coalesce(12).mapInArrow(sums, "a binary, b binary").collect()
        a = sum(np.frombuffer(p.a).reshape(2, features.features + 1, -1) for p in parts)
        b = sum(np.frombuffer(p.b).reshape(2, -1) for p in parts)
        solve = lambda a, b: np.linalg.solve(a + (ridge * max(a[-1, -1], 1.0) + 1e-3) * np.eye(len(a)), b)
        rows = sample.select("doc_id", "stats", "y").toPandas()  # one row for each id of the draw
    finally:
        scratch.close()
    z, y = features(np.asarray(rows["stats"].tolist())), rows["y"].to_numpy()
    fold = rows["doc_id"].to_numpy() // 7 % 2
    other = np.where(fold == 0, z @ solve(a[1], b[1]), z @ solve(a[0], b[0]))
    return QualityModel(features, solve(a[0] + a[1], b[0] + b[1]), *isotonic(other, y))


def classify(docs: DataFrame, labels: DataFrame, label: str = "quality", threshold: float = 0.3, fit_rows: int = FIT_ROWS) -> DataFrame:
    """doc_id, held_out, score and predicted of every row of docs (doc_id, text), in one pass over the rows.

    The score rests on the text alone. Null and empty texts have the score of an empty text; null ids are scored and not held out;
    repeated rows score alike; an empty table gives no rows; columns that clash or are not named here are left out. Labels are
    taken from at most about fit_rows ids, the greatest label and the least text where an id has several."""
    import pyarrow as pa

    model = fit(docs, labels, label, fit_rows)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(model.score(statistics_of(b, 1)))], names=["doc_id", "score"])

    out = spread(docs.select(F.col("doc_id").cast("bigint"), "text")).mapInArrow(score, "doc_id bigint, score double")
    return out.select("doc_id", held_out("doc_id").alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = 0.3, fit_rows: int = FIT_ROWS) -> DataFrame:
    """docs without the rows whose text scores under the threshold; all columns stay, whatever their names.

    Rows are scored and dropped where they are, so nothing is joined or shuffled. Null texts score as empty ones; rows with null or
    repeated ids are judged by their texts, each for itself; an empty table stays empty."""
    import pyarrow as pa

    model, at = fit(docs, labels, "quality", fit_rows), docs.columns.index("text")

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i, j in slices(b, at):
                part = b.slice(i, j - i)
                yield part.filter(pa.array(model.score(statistics_of(part, at)) >= threshold))
        release()

    return spread(docs).mapInArrow(keep, docs.schema)
