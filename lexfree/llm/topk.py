"""Exact top-k inner products by a three-phase uniform threshold over blocks of dimensions."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, number_rows, spread

#: Rows and queries in a block.
ROW_BLOCK, QUERY_BLOCK = 4096, 512
#: Lists (blocks of dimensions) that a score is the sum of. Where scores scatter like sums of independent parts, about n^(1 - 1 / lists) of n rows
#: reach the share of the cutoff in a list, so few lists send few entries.
LISTS = 2
#: Lists of one query that one task merges at once.
FAN_IN = 64
#: Components are counted in parts of 1 / SCALE.
SCALE = 64.0


def quantise(vectors: DataFrame, scale: float = SCALE) -> DataFrame:
    """vec_id and q, the components as floor(scale * x), of the rows with an id, a vector and finite components alone."""
    x = F.transform("embedding", lambda v: v.cast("double"))
    finite = lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))
    rows = vectors.select(F.col("vec_id").cast("bigint").alias("vec_id"), x.alias("x"))
    rows = rows.filter(F.col("vec_id").isNotNull() & F.col("x").isNotNull() & F.forall("x", lambda v: F.coalesce(finite(v), F.lit(False))))
    return rows.select("vec_id", F.transform("x", lambda v: F.floor(v * scale).cast("bigint")).alias("q"))


def _matrix(q, n: int, width: int) -> np.ndarray:
    """As doubles where every inner product is exact in them, else as 64-bit or, beyond that, unbounded integers."""
    q = np.asarray(q, dtype=np.int64).reshape(n, width)
    most = float(np.abs(q.astype(np.float64)).max(initial=0))
    if most * most * max(width, 1) < 2**53:
        return q.astype(np.float64)
    return q if most * most * max(width, 1) < 2**62 else q.astype(object)


def _same_kind(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    kind = object if object in (a.dtype, b.dtype) else np.int64 if np.int64 in (a.dtype, b.dtype) else np.float64
    return a.astype(kind), b.astype(kind)


def _cells(rows: DataFrame, size: int, lists: int) -> DataFrame:
    """list, dims, block, nos, ids, q (all components of the list in one array) and whole (all components of all lists, which are only
    looked at for rows over the threshold) of the rows, `size` of one dimension count in a block."""
    rows = rows.withColumn("block", F.floor(F.col("no") / size).cast("int"))
    packed = rows.groupBy("dims", "block").agg(F.sort_array(F.collect_list(F.struct("no", "vec_id", "q"))).alias("rows"))  # at most `size` rows in a group
    edge = lambda i: F.floor(F.col("dims") * i / lists).cast("int")
    one = lambda i: F.struct(F.lit(i).alias("list"), F.flatten(F.transform("rows.q", lambda q: F.slice(q, edge(i) + 1, edge(i + 1) - edge(i)))).alias("q"))
    split = packed.select("dims", "block", F.col("rows.no").alias("nos"), F.col("rows.vec_id").alias("ids"), F.flatten("rows.q").alias("whole"), F.explode(F.array(*[one(i) for i in range(lists)])).alias("part"))
    return split.select("part.list", "dims", "block", "nos", "ids", "part.q", "whole")


def _pairs(asked: DataFrame, cells: DataFrame, lists: int) -> DataFrame:
    """Each block of queries with each block of rows, list by list: the search's inherent work, streamed block by block."""
    asked = asked.select(*[F.col(c).alias(f"query_{c}") for c in asked.columns])
    sides = lambda i: (asked.filter(F.col("query_list") == i), cells.filter(F.col("list") == i))
    return reduce(DataFrame.union, (a.crossJoin(b) for a, b in map(sides, range(lists))))


def partial_scores(x) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Query ids, row numbers and the local scores of a pair of blocks in one list; a query's own id has the least score there is."""
    n, m = len(x.query_ids), len(x.ids)
    width = len(x.q) // m
    a, b = _same_kind(_matrix(x.query_q, n, width), _matrix(x.q, m, width))
    scores = a @ b.T
    qids, ids = np.asarray(x.query_ids, np.int64), np.asarray(x.ids, np.int64)
    return qids, np.asarray(x.nos, np.int64), scores, qids[:, None] == ids[None, :]


def top_k(vectors: DataFrame, k: int = 20, every: int = 20, lists: int = LISTS, report: dict | None = None) -> DataFrame:
    """query_id, rank, vec_id, score: for each row whose vec_id is divisible by `every`, its k best inner products among all other rows.

    A score is the sum of its lists' partial scores, one list for each block of dimensions; the lists lie apart, cut into cells of ROW_BLOCK
    rows, and blocks of QUERY_BLOCK queries visit the cells of each list.
    1. Each list sends a query its local head, the k best partial scores. The rows in the heads are scored in full; the k-th best of these
       scores is a safe cutoff, which k rows reach.
    2. The cutoff goes back. What the lists' k-th best scores together have over it is shared out equally: a row that reaches the cutoff has a
       list in which it lacks no more than that share of the list's k-th best score. So each list collects the rows over its threshold, and
       visits only cells whose head is over it.
    3. The remaining parts of the rows so collected, and of no others, are resolved where their vectors lie, and only rows that reach the
       cutoff are sent on. The k best of them, by score and then smaller vec_id, are the answer.
    Of rows with one vector, only the k + 1 smallest vec_ids can be in an answer, and repeated rows count by their number; so a vector that very
    many rows share is a few rows. Merging takes FAN_IN cells' heads at a time.

    Vectors that are null, have a null id, or hold null or non-finite components take no part. A query meets vectors of as many
    dimensions only. Rows that share a vec_id: each is a candidate; as a query the least vector counts, and no row of its own id is a
    candidate. Fewer than k candidates: all. Ties go to the smaller vec_id. An empty table gives no rows. report: gets the numbers of rows,
    queries, entries collected in phase 2 (and resolved in 3) and those that reach the cutoff."""
    spark = vectors.sparkSession
    scratch = Scratch(spark, "topk")
    kept = scratch.save(quantise(spread(vectors)).withColumn("dims", F.size("q")), "vectors")
    asked = kept.filter(F.pmod("vec_id", F.lit(every)) == 0).groupBy("vec_id").agg(F.min(F.struct("dims", "q")).alias("v")).select("vec_id", "v.dims", "v.q")
    n = kept.count()
    asked = scratch.save(number_rows(asked, F.col("vec_id"), [F.col("vec_id")], "no", rows=n // every), "asked")
    same = kept.groupBy("vec_id", "dims", "q").agg(F.least(F.count(F.lit(1)), F.lit(k)).cast("int").alias("times"))
    same = same.withColumn("of_vector", F.row_number().over(Window.partitionBy("q").orderBy("vec_id"))).filter(F.col("of_vector") <= k + 1).drop("of_vector")
    rows = scratch.save(number_rows(same, F.struct("vec_id", "q"), [F.col("vec_id"), F.col("q")], "no", rows=n), "rows")
    cells = scratch.save(_cells(rows, ROW_BLOCK, lists), "cells")
    query_cells = scratch.save(_cells(asked, QUERY_BLOCK, lists).drop("nos"), "query_cells")

    def heads(batches):
        for batch in batches:
            for x in batch.itertuples(index=False):
                if x.query_dims != x.dims:
                    continue
                qids, nos, scores, own = partial_scores(x)
                found = []
                for q, s in enumerate(scores):
                    others = np.flatnonzero(~own[q])
                    s = s[others]
                    best = np.argpartition(-s.astype(np.float64), k - 1)[:k] if len(s) > k else np.arange(len(s))
                    found.append([{"score": int(s[i]), "no": int(nos[others[i]])} for i in best])
                yield pd.DataFrame({"query_id": qids, "list": x.list, "block": x.block, "query_block": x.query_block, "head": found})

    kinds = "query_id bigint, list int, block int, query_block int, head array<struct<score:bigint,no:bigint>>"
    local = scratch.save(_pairs(query_cells.drop("whole"), cells.drop("whole"), lists).mapInPandas(heads, kinds), "heads")
    best = scratch.save(_merge(local.select("query_id", "list", "block", "head"), k, cells), "best")
    seen = best.select("query_id", F.explode("head.no").alias("no")).distinct()
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score")))
    kth = _resolved(seen, rows, asked).withColumn("nth", place).filter(F.col("nth") == k).select("query_id", F.col("score").alias("cutoff"))
    # what a row must have in a list: the list's k-th best score less an equal share of what these scores together have over the cutoff
    heads_of = best.select("query_id", "list", F.array_min("head.score").alias("base"))
    over = heads_of.groupBy("query_id").agg(F.sum("base").alias("bases")).join(kth, "query_id", "left")
    need = (F.col("base") * lists - (F.col("bases") - F.col("cutoff"))).alias("need")  # times the number of lists, to stay whole; null without a cutoff
    needs = scratch.save(heads_of.join(over, "query_id").select("query_id", "list", "cutoff", need), "needs")
    live = local.join(needs.select("query_id", "list", "need"), ["query_id", "list"]).filter(F.col("need").isNull() | (F.array_max("head.score") * lists >= F.col("need")))
    live = live.groupBy(F.col("query_block").alias("block"), "list").agg(F.collect_set("block").alias("live"))  # numbers of blocks alone
    cuts = needs.join(asked.select(F.col("vec_id").alias("query_id"), F.floor(F.col("no") / QUERY_BLOCK).cast("int").alias("block"), "dims"), "query_id")
    cuts = cuts.groupBy("dims", "block", "list").agg(F.map_from_entries(F.collect_list(F.struct("query_id", F.struct("need", "cutoff")))).alias("cut"))
    sharp = scratch.save(query_cells.join(cuts, ["dims", "block", "list"]).join(live, ["block", "list"]), "sharp")

    def over_share(batches):
        for batch in batches:
            for x in batch.itertuples(index=False):
                if x.query_dims != x.dims or x.block not in x.query_live:
                    continue
                qids, nos, scores, own = partial_scores(x)
                cut = dict(x.query_cut)
                queries, rows_ = _same_kind(_matrix(x.query_whole, len(qids), x.dims), _matrix(x.whole, len(nos), x.dims))
                out_q, out_no, out_score, met = [], [], [], 0
                for q, qid in enumerate(qids.tolist()):
                    need, cutoff = (cut[qid]["need"], cut[qid]["cutoff"]) if isinstance(cut[qid], dict) else tuple(cut[qid])
                    at = np.flatnonzero(~own[q] if need is None else ~own[q] & np.asarray(scores[q] * lists >= need, bool))
                    met += len(at)
                    total = rows_[at] @ queries[q]
                    if cutoff is not None:
                        at, total = at[total >= cutoff], total[total >= cutoff]
                    out_q += [qid] * len(at)
                    out_no += nos[at].tolist()
                    out_score += [int(t) for t in total]
                yield pd.DataFrame({"query_id": [*out_q, None], "no": [*out_no, None], "score": [*out_score, met]}).astype("Int64")

    found = scratch.save(_pairs(sharp, cells, lists).mapInPandas(over_share, "query_id bigint, no bigint, score bigint"), "found")
    if report is not None:
        report |= {"rows": rows.count(), "queries": asked.count(), "entries": found.filter("no IS NULL").agg(F.sum("score")).first()[0], "reached": found.filter("no IS NOT NULL").count()}
    every_one = found.filter("no IS NOT NULL").dropDuplicates(["query_id", "no"]).join(rows.select("no", "vec_id", "times"), "no")
    every_one = every_one.withColumn("again", F.explode(F.sequence(F.lit(1), F.col("times"))))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return every_one.withColumn("rank", rank).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _resolved(pairs: DataFrame, rows: DataFrame, asked: DataFrame) -> DataFrame:
    """pairs (query_id, no and more) with the row's vec_id and times, and the score from both vectors."""
    a = asked.select(F.col("vec_id").alias("query_id"), F.col("q").alias("query_q"))
    both = pairs.join(rows.select("no", "vec_id", "times", "q"), "no").join(a, "query_id")
    score = F.aggregate(F.zip_with("q", "query_q", lambda x, y: x * y), F.lit(0).cast("bigint"), lambda acc, x: acc + x)
    return both.withColumn("score", score).drop("q", "query_q")


def _merge(local: DataFrame, k: int, cells: DataFrame) -> DataFrame:
    """query_id, list and head: the k greatest entries of each query's cells in a list, FAN_IN cells at a time."""
    out = local.withColumn("group", F.floor(F.col("block") / FAN_IN).cast("int"))
    n = cells.agg(F.coalesce(F.max("block"), F.lit(0))).first()[0] + 1
    while True:
        last = n <= FAN_IN
        merged = F.slice(F.sort_array(F.flatten(F.collect_list("head")), asc=False), 1, k)
        out = out.groupBy("query_id", "list", *[] if last else ["group"]).agg(merged.alias("head"))
        if last:
            return out
        n = -(-n // FAN_IN)
        out = out.withColumn("group", F.floor(F.col("group") / FAN_IN).cast("int"))
