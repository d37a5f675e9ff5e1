"""The methods that the search is compared with, over the same collections and measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.lineage import hinted
from ..plans.params import BASELINE, SearchParams
from . import scoring, signature


def boolean_and(tfs: DataFrame, terms: DataFrame) -> DataFrame:
    """query_id, doc_id of documents that hold all terms of a request."""
    n = terms.groupBy("query_id").agg(F.countDistinct("term").alias("n"))
    rows = tfs.filter("tf > 0").join(hinted(terms.select("query_id", "term").distinct()), "term").groupBy("query_id", "ord").agg(F.count(F.lit(1)).alias("found"))
    return rows.join(hinted(n), "query_id").filter("found = n").select("query_id", (F.col("ord") - 1).alias("doc_id"))


def boolean_or(tfs: DataFrame, terms: DataFrame) -> DataFrame:
    """... that hold any."""
    rows = tfs.filter("tf > 0").join(hinted(terms.select("query_id", "term").distinct()), "term")
    return rows.select("query_id", (F.col("ord") - 1).alias("doc_id")).distinct()


def postings(words: DataFrame, corpus: DataFrame) -> DataFrame:
    """Inverted file of separated text: term, ord, tf, len."""
    rows = words.groupBy(F.col("word").alias("term"), (F.col("doc_id") + 1).alias("ord")).agg(F.count(F.lit(1)).alias("tf"))
    return rows.join(corpus.select("ord", "len"), "ord").select("term", "ord", "tf", "len")


def rank_frequencies(tfs: DataFrame, terms: DataFrame, coll: DataFrame, p: SearchParams = BASELINE, k: int | None = 20, dfs: DataFrame | None = None) -> DataFrame:
    """Ranking of all documents by frequencies (term, ord, tf, len), without early stop. dfs: rows with the term, by default."""
    tfs = tfs.join(hinted(terms.select("term").distinct()), "term", "left_semi")
    dfs = tfs.groupBy("term").agg(F.count(F.lit(1)).alias("df")) if dfs is None else dfs
    weights = scoring.weighted(terms, dfs, coll, p.kq)
    return scoring.ranking(scoring.scores(tfs, weights, coll, p), k)


def word_signature_rank(bits: DataFrame, terms: DataFrame, coll: DataFrame, wanted: DataFrame, p: SearchParams = BASELINE, k: int = 20) -> DataFrame:
    """A word signature file alone: no frequencies, the bound is the score."""
    hits = signature.probe_rows(bits, wanted)
    weights = scoring.weighted(terms, hits.groupBy("term").agg(F.count(F.lit(1)).alias("df")), coll, p.kq)
    ub = scoring.upper_bounds(hits, weights.withColumn("selected", F.lit(True)), p)
    return scoring.ranking(ub, k, "ub")


def block_frequencies(corpus: DataFrame, code: DataFrame, wanted: DataFrame, block: int, layout=signature.DEFAULT_LAYOUT) -> DataFrame:
    """term, ord, tf (logical blocks of so many characters that the signature file takes to hold the term), len."""
    starts = F.sequence(F.lit(0), F.floor(F.greatest(F.col("len") - 1, F.lit(0)) / block).cast("int"))
    blocks = corpus.filter("len > 0").select("ord", "len", F.posexplode(F.transform(starts, lambda b: F.substring(F.col("body"), b * block + 1, F.lit(block)))).alias("b", "body"))
    blocks = blocks.withColumn("at", F.struct("ord", "b"))
    features = blocks.select(F.col("at").alias("ord"), F.explode(signature.feature_array("body", layout)).alias("feature"))
    bits = features.join(hinted(code), "feature").select("ord", "bit").distinct()
    hits = signature.probe_rows(bits, wanted).groupBy("term", F.col("ord.ord").alias("ord")).agg(F.count(F.lit(1)).alias("tf"))
    return hits.join(corpus.select("ord", "len"), "ord").select("term", "ord", "tf", "len")


def leveled_frequencies(words: DataFrame, corpus: DataFrame, wanted: DataFrame, levels: int = 4, bits: int = 1024) -> DataFrame:
    """term, ord, tf (the highest level that hits), len: one word signature file for each frequency up to `levels`."""
    counted = words.groupBy("doc_id", "word").agg(F.least(F.count(F.lit(1)), F.lit(levels)).alias("top"))
    rows = counted.select("doc_id", "word", F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("top").cast("bigint"))).alias("level"))
    rows = rows.select(F.struct((F.col("doc_id") + 1).alias("o"), "level").alias("ord"), "word")
    file = rows.select("ord", F.explode(signature.word_bits("word", bits)).alias("bit")).distinct()
    hits = signature.probe_rows(file, wanted).groupBy("term", F.col("ord.o").alias("ord")).agg(F.max("ord.level").alias("tf"))
    return hits.join(corpus.select("ord", "len"), "ord").select("term", "ord", "tf", "len")


def description_file(words: DataFrame) -> DataFrame:
    """ord and tfmap: each document's word frequencies as one map."""
    rows = words.groupBy("doc_id", "word").agg(F.count(F.lit(1)).alias("tf")).groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("word", "tf"))).alias("tfmap"))
    return rows.select((F.col("doc_id") + 1).alias("ord"), "tfmap")


def description_rank(bits: DataFrame, description: DataFrame, corpus: DataFrame, terms: DataFrame, wanted: DataFrame, coll: DataFrame, p: SearchParams = BASELINE) -> DataFrame:
    """Word signature file for candidates, description file for frequencies, exact stop; document-at-a-time."""
    hits = signature.probe_rows(bits, wanted)
    weights = scoring.weighted(terms, hits.groupBy("term").agg(F.count(F.lit(1)).alias("df")), coll, p.kq).withColumn("selected", F.lit(True))
    cands = scoring.prerank(scoring.upper_bounds(hits, weights, p))
    tfs = hits.join(description, "ord").select("term", "ord", F.coalesce(F.try_element_at("tfmap", F.col("term")), F.lit(0)).alias("tf")).join(corpus.select("ord", "len"), "ord")
    done = cands.join(scoring.scores(tfs, weights, coll, p), ["query_id", "ord"])
    stop = scoring.stop_step(done, p)
    return scoring.ranking(done.join(stop, "query_id").filter("pos <= l_star"), p.k)


def cosine_rank(posts: DataFrame, terms: DataFrame, coll: DataFrame, k: int = 20) -> DataFrame:
    """Vector space model: cosine of tf * idf vectors, which needs all frequencies of a document for its length."""
    dfs = posts.groupBy("term").agg(F.count(F.lit(1)).alias("df"))
    n = coll.select("n_docs")
    weights = dfs.crossJoin(F.broadcast(n)).select("term", scoring.idf(F.col("df"), F.col("n_docs")).alias("idf"))
    whole = lambda x: F.round(x, 9).cast("decimal(28,9)")  # noqa: E731  sums of decimals are alike in any order
    docs = posts.join(weights, "term").withColumn("x", F.col("tf") * F.col("idf"))
    norms = docs.groupBy("ord").agg(F.sum(whole(F.col("x") * F.col("x"))).alias("sq"))
    q = terms.join(hinted(weights.join(terms.select("term").distinct(), "term", "left_semi")), "term").select("query_id", "term", (F.col("qf") * F.col("idf")).alias("y"))
    qn = q.groupBy("query_id").agg(F.sum(whole(F.col("y") * F.col("y"))).alias("qsq"))
    dots = docs.join(hinted(q), "term").groupBy("query_id", "ord").agg(F.sum(whole(F.col("x") * F.col("y"))).alias("dot"))
    rows = dots.join(norms, "ord").join(hinted(qn), "query_id")
    cos = F.when((F.col("sq") > 0) & (F.col("qsq") > 0), F.col("dot").cast("double") / F.sqrt(F.col("sq").cast("double") * F.col("qsq").cast("double"))).otherwise(F.lit(0.0))
    rows = rows.select("query_id", "ord", F.floor(cos * F.lit(float(scoring.NANO))).cast("bigint").alias("rel"))
    return cosine_ranking(rows, k)


def cosine_ranking(rows: DataFrame, k: int = 20) -> DataFrame:
    """query_id, doc_id, score, rank of the k best by scores of six digits, ties by document."""
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc(F.round(F.col("rel") / F.lit(float(scoring.NANO)), 6)), "ord"))
    rows = rows.withColumn("rank", rank).filter(F.col("rank") <= k)
    return rows.select("query_id", (F.col("ord") - 1).alias("doc_id"), F.round(F.col("rel") / F.lit(float(scoring.NANO)), 6).alias("score"), "rank")
