"""Accuracy and cost measures of rankings."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.lineage import hinted


def recall_precision(ranking: DataFrame, qrels: DataFrame) -> DataFrame:
    """query_id, rank, recall, precision of the requests that have relevant documents."""
    n = qrels.groupBy("query_id").agg(F.count(F.lit(1)).alias("n_relevant"))
    rows = ranking.join(hinted(n), "query_id").join(qrels.select("query_id", "doc_id", F.lit(1).alias("hit")), ["query_id", "doc_id"], "left")
    found = F.sum(F.coalesce("hit", F.lit(0))).over(Window.partitionBy("query_id").orderBy("rank"))
    rows = rows.withColumn("found", found)
    return rows.select("query_id", "rank", F.round(F.col("found") / F.col("n_relevant"), 6).alias("recall"), F.round(F.col("found") / F.col("rank"), 6).alias("precision"))


def at_judged(ranks: DataFrame, qrels: DataFrame) -> DataFrame:
    """recall_precision at the ranks (query_id, rank) of relevant documents alone: between two of them recall stays and precision falls, so the
    greatest precision at a recall is there."""
    n = qrels.groupBy("query_id").agg(F.count(F.lit(1)).alias("n_relevant"))
    rows = ranks.join(hinted(n), "query_id").withColumn("found", F.row_number().over(Window.partitionBy("query_id").orderBy("rank")))
    return rows.select("query_id", "rank", F.round(F.col("found") / F.col("n_relevant"), 6).alias("recall"), F.round(F.col("found") / F.col("rank"), 6).alias("precision"))


def interpolated(rp: DataFrame, qrels: DataFrame) -> DataFrame:
    """level (recall 0, 0.1 ... 1), precision: the greatest precision at that recall or more, 0 where it is not reached, averaged over all
    judged requests."""
    spark = rp.sparkSession
    levels = spark.range(11).select((F.col("id") / 10).alias("level"))
    asked = qrels.select("query_id").distinct().crossJoin(F.broadcast(levels))  # eleven rows
    best = asked.join(rp, "query_id", "left").groupBy("query_id", "level").agg(F.coalesce(F.max(F.when(F.col("recall") >= F.col("level") - 1e-9, F.col("precision"))), F.lit(0.0)).alias("p"))
    return best.groupBy("level").agg(F.round(F.sum(F.col("p").cast("decimal(20,6)")).cast("double") / F.count(F.lit(1)), 6).alias("precision"))


def overlap(ranking: DataFrame, exact: DataFrame, k: int) -> DataFrame:
    """query_id, overlap: share of the exact top k that a ranking's top k holds."""
    top, ref = ranking.filter(F.col("rank") <= k), exact.filter(F.col("rank") <= k)
    same = ref.join(top.select("query_id", "doc_id", F.lit(1).alias("hit")), ["query_id", "doc_id"], "left")
    return same.groupBy("query_id").agg(F.round(F.sum(F.coalesce("hit", F.lit(0))) / F.count(F.lit(1)), 6).alias("overlap"))


def losses(result_rank: DataFrame, exact: DataFrame, candidates: DataFrame, opened: DataFrame, k: int) -> DataFrame:
    """query_id and the documents of the exact top k that a search lacks: never candidates, candidates but not opened, or opened
    and ordered otherwise."""
    keys = ["query_id", "doc_id"]
    ids = lambda df, name: df.select("query_id", (F.col("ord") - 1).alias("doc_id"), F.lit(1).alias(name))
    lost = exact.filter(F.col("rank") <= k).join(result_rank.filter(F.col("rank") <= k), keys, "left_anti")
    rows = lost.join(ids(candidates, "cand"), keys, "left").join(ids(opened, "open"), keys, "left")
    return rows.groupBy("query_id").agg(F.count_if(F.col("cand").isNull()).alias("missed_not_candidate"), F.count_if(F.col("cand").isNotNull() & F.col("open").isNull()).alias("missed_unopened"), F.count_if(F.col("open").isNotNull()).alias("reordered"))


def gain(levels: DataFrame, base: float) -> DataFrame:
    """setting, precision at recall 1.0, and its gain over that of the base setting as a share; 0 where the base has none."""
    last = levels.filter(F.abs(F.col("level") - 1.0) < 1e-9).select("setting", "precision")
    one = last.filter(F.col("setting") == base).select(F.col("precision").alias("b"))  # one row
    rows = last.crossJoin(F.broadcast(one))
    return rows.select("setting", "precision", F.round(F.when(F.col("b") > 0, (F.col("precision") - F.col("b")) / F.col("b")).otherwise(F.lit(0.0)), 6).alias("gain"))


def speed_up(costs: DataFrame, base: float, cost: str) -> DataFrame:
    """setting, the mean cost of a request, and how many times less it is than that of the base setting."""
    one = costs.filter(F.col("setting") == base).select(F.col(cost).alias("b"))  # one row
    rows = costs.crossJoin(F.broadcast(one))
    return rows.select("setting", cost, F.round(F.col("b") / F.col(cost), 6).alias("times"))


def mean(rows: DataFrame, *cols: str) -> DataFrame:
    """Averages over the requests, of whole numbers or six digits."""
    return rows.agg(*[F.round(F.sum(F.col(c).cast("decimal(24,6)")).cast("double") / F.count(F.lit(1)), 6).alias(f"avg_{c}") for c in cols])


def break_quality(probs: DataFrame, truth: DataFrame, threshold: float) -> DataFrame:
    """precision, recall, f1 of the breaks over a threshold against true ones (query_id, pos, i)."""
    found = probs.filter(F.col("p") > threshold).select("query_id", "pos", "i", F.lit(1).alias("a"))
    both = found.join(truth.select("query_id", "pos", "i", F.lit(1).alias("b")), ["query_id", "pos", "i"], "full")
    hit, a, b = F.count_if(F.col("a").isNotNull() & F.col("b").isNotNull()), F.count("a"), F.count("b")
    rows = both.agg(hit.alias("hit"), a.alias("n_found"), b.alias("n_true"))
    share = lambda x, y: F.round(F.when(F.col(y) > 0, F.col(x) / F.col(y)).otherwise(F.lit(0.0)), 6)
    f1 = F.when(F.col("n_found") + F.col("n_true") > 0, 2 * F.col("hit") / (F.col("n_found") + F.col("n_true"))).otherwise(F.lit(0.0))
    return rows.select(F.lit(float(threshold)).alias("threshold"), "n_found", "n_true", share("hit", "n_found").alias("precision"), share("hit", "n_true").alias("recall"), F.round(f1, 6).alias("f1"))


def false_drops(tfs: DataFrame) -> DataFrame:
    """hits, true_hits, false_share and inflation of the document frequencies by the signature file."""
    return drop_shares(tfs.agg(F.count(F.lit(1)).alias("hits"), F.count_if(F.col("tf") > 0).alias("true_hits")))


def drop_shares(rows: DataFrame) -> DataFrame:
    """The same from both sums."""
    return rows.select("hits", "true_hits", F.round((F.col("hits") - F.col("true_hits")) / F.col("hits"), 6).alias("false_share"), F.round(F.col("hits") / F.col("true_hits"), 6).alias("inflation"))


def tightness(evaluated: DataFrame) -> DataFrame:
    """avg_ratio of scores to bounds over all evaluated candidates."""
    ratio = F.when(F.col("ub") > 0, F.round(F.col("rel") / F.col("ub"), 9)).otherwise(F.lit(1.0))
    return evaluated.agg(F.round(F.sum(ratio.cast("decimal(24,9)")).cast("double") / F.count(F.lit(1)), 6).alias("avg_ratio"))
