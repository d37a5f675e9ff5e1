"""Scores, bounds and the two phases of evaluation.

Contributions are whole nano-units, rounded down for scores and up for bounds: sums do not depend on order, and a bound stays one."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.chars import occurrences, words_of
from ..plans.lineage import hinted
from ..plans.params import SearchParams

NANO = 1_000_000_000
#: Opened documents (of all requests) whose lists of terms may be broadcast to the scan of the collection.
MOST_LISTS = 50_000


def idf(df: Column, n_docs: Column) -> Column:
    return F.log(n_docs.cast("double") / df.cast("double"))


def query_weight(qf: Column, kq: float) -> Column:
    return qf.cast("double") / (F.lit(float(kq)) + qf.cast("double"))


def norm(length: Column, avg_len: Column, p: SearchParams) -> Column:
    return F.lit(float(p.kd)) * (F.lit(float(p.lam)) * length.cast("double") / avg_len + (F.lit(1.0) - F.lit(float(p.lam))))


def nano_score(weight: Column, tf: Column, nrm: Column) -> Column:
    """A term's part of the score; 0 where it does not occur, also with a norm of 0."""
    return F.when(tf > 0, F.floor(F.lit(float(NANO)) * (weight * (tf.cast("double") / (nrm + tf.cast("double")))))).otherwise(F.lit(0)).cast("bigint")


def nano_bound(weight: Column) -> Column:
    return F.ceil(F.lit(float(NANO)) * weight).cast("bigint")


def weighted(terms: DataFrame, dfs: DataFrame, coll: DataFrame, kq: float = 0.0) -> DataFrame:
    """query_id, term, qf, df, idf, w (idf times query weight). Terms without a document frequency are left out: nothing holds them."""
    rows = terms.join(dfs, "term").crossJoin(F.broadcast(coll.select("n_docs")))
    rows = rows.withColumn("idf", idf(F.col("df"), F.col("n_docs")))
    return rows.select("query_id", "term", "qf", "df", "idf", (F.col("idf") * query_weight(F.col("qf"), kq)).alias("w"))


def select_terms(rows: DataFrame, p: SearchParams) -> DataFrame:
    """Adds `selected`: whether a term finds candidates. Mode `keep`: idf over (1 - beta) of the request's greatest; `printed`: over beta of it.
    beta = 1 in mode keep selects all. Mode `discard` selects as keep does, but the others are dropped altogether."""
    top = F.max("idf").over(Window.partitionBy("query_id"))
    share = F.lit(p.beta if p.beta_mode == "printed" else 1.0 - p.beta)
    chosen = (F.col("idf") > share * top) | F.lit(p.beta == 1.0 and p.beta_mode != "printed")
    rows = rows.withColumn("selected", chosen)
    return rows.filter("selected") if p.beta_mode == "discard" else rows


def upper_bounds(hits: DataFrame, terms: DataFrame, p: SearchParams, most_signal: int = 0) -> DataFrame:
    """query_id, ord, ub of every candidate: weights of the selected terms it is taken to hold, plus gamma times those of the rest, and the
    most that a length correction and another signal can add."""
    chosen = terms.filter("selected").select("query_id", "term", "w")
    rest = F.sum(F.when(F.col("selected"), 0).otherwise(nano_bound(F.lit(float(p.gamma)) * F.col("w"))))
    more = terms.groupBy("query_id").agg((rest + F.ceil(F.lit(float(NANO) * p.len_corr) * F.count(F.lit(1))) + most_signal).cast("bigint").alias("rest"))
    rows = hits.join(hinted(chosen), "term").groupBy("query_id", "ord").agg(F.sum(nano_bound(F.col("w"))).alias("ub"))
    rows = rows.join(hinted(more), "query_id", "left")
    return rows.select("query_id", "ord", (F.col("ub") + F.coalesce("rest", F.lit(0))).alias("ub"))


def bound_counts(bounds: DataFrame) -> DataFrame:
    """query_id, ub, n: candidates by bound. Bounds are sums over subsets of a request's terms, so this table is small however many
    candidates there are, and it says where a candidate stands and how many bounds lie over a score."""
    return bounds.groupBy("query_id", "ub").agg(F.count(F.lit(1)).alias("n"))


def _before(counts: DataFrame) -> DataFrame:
    over = Window.partitionBy("query_id").orderBy(F.desc("ub")).rowsBetween(Window.unboundedPreceding, -1)
    return counts.withColumn("before", F.coalesce(F.sum("n").over(over), F.lit(0)))


def prerank(bounds: DataFrame, counts: DataFrame | None = None) -> DataFrame:
    """Adds pos: the place by falling bound, ties by document. Only candidates of one bound are sorted together."""
    firsts = _before(bound_counts(bounds) if counts is None else counts).select("query_id", "ub", "before")
    own = F.row_number().over(Window.partitionBy("query_id", "ub").orderBy("ord"))
    return bounds.withColumn("own", own).join(hinted(firsts), ["query_id", "ub"]).select("query_id", "ord", "ub", (F.col("before") + F.col("own")).alias("pos"))


def heads(bounds: DataFrame, counts: DataFrame, wanted: DataFrame) -> DataFrame:
    """query_id, ord, ub, pos of the candidates of wanted (query_id, low, high) with a place over low, up to high.

    The counts say which bounds reach so far; only candidates with these are ranked, and a task keeps no more of them than the highest
    place wanted."""
    limits = _before(counts).join(hinted(wanted), "query_id").filter("before < high").groupBy("query_id").agg(F.min("ub").alias("least"), F.first("low").alias("low"), F.first("high").alias("high"))
    n, most = wanted.agg(F.count(F.lit(1)), F.max("high")).first()
    limits = F.broadcast(limits) if n <= MOST_LISTS else limits
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("ub"), "ord"))
    rows = bounds.join(limits, "query_id").filter("ub >= least").withColumn("pos", place.cast("bigint"))
    return rows.filter(F.col("pos") <= int(most or 0)).filter("pos > low AND pos <= high").select("query_id", "ord", "ub", "pos")


def open_documents(cands: DataFrame, corpus: DataFrame, terms: DataFrame, coll: DataFrame, p: SearchParams, signal: DataFrame | None = None) -> DataFrame:
    """cands (a written table) with rel: the score by the frequencies counted in the opened documents, with the length correction and the
    other signal (ord, signal in nano-units) where there are any.

    The terms of all requests that open a document come to it as one list, so its body is read once and each term is counted in it once."""
    weights = terms.select("query_id", "term", "w")
    lists = cands.select("query_id", "ord").join(hinted(weights.select("query_id", "term")), "query_id").groupBy("ord").agg(F.collect_set("term").alias("terms"))
    few = cands.limit(MOST_LISTS + 1).count() <= MOST_LISTS
    tfs = _counted(F.broadcast(lists) if few else lists, corpus, p.tf_mode).filter("tf > 0").select("term", "ord", "tf", "len")
    rows = cands.join(scores(tfs, terms, coll, p), ["query_id", "ord"], "left").withColumn("rel", F.coalesce("rel", F.lit(0).cast("bigint")))
    if p.len_corr:
        rows = length_corrected(rows, terms, corpus, coll, p.len_corr, bounds=False)
    if signal is not None:
        rows = rows.join(signal.select("ord", "signal"), "ord", "left").withColumn("rel", F.col("rel") + F.coalesce("signal", F.lit(0).cast("bigint")))
    return rows.select(*cands.columns, "rel")


def _counted(lists: DataFrame, corpus: DataFrame, tf_mode: str = "substring") -> DataFrame:
    """ord, len, term, tf of lists (ord, terms). Mode token counts words of the spaced view, which the corpus must have."""
    if tf_mode == "token":
        if "spaced" not in corpus.columns:
            raise ValueError("tf_mode token needs an index built with spaced=True: a run-on body has no words")
        body, count = "spaced", lambda t: F.size(F.filter(words_of("spaced"), lambda x: x == t)).cast("bigint")
    else:
        body, count = "body", lambda t: occurrences(F.col("body"), t)
    rows = corpus.select("ord", body, "len").join(lists, "ord")
    return rows.select("ord", "len", F.explode(F.transform("terms", lambda t: F.struct(t.alias("term"), count(t).alias("tf")))).alias("x")).select("ord", "len", "x.term", "x.tf")


def term_freqs(hits: DataFrame, corpus: DataFrame, tf_mode: str = "substring") -> DataFrame:
    """term, ord, tf, len of every hit: frequencies counted in the text; 0 is a false drop."""
    lists = hits.groupBy("ord").agg(F.collect_list("term").alias("terms"))  # at most the batch's terms
    return _counted(lists, corpus, tf_mode).select("term", "ord", "tf", "len")


def scores(tfs: DataFrame, terms: DataFrame, coll: DataFrame, p: SearchParams) -> DataFrame:
    """query_id, ord, rel from frequencies (term, ord, tf, len): one equi-join and a sum with partial aggregation."""
    rows = tfs.join(hinted(terms.select("query_id", "term", "w")), "term").crossJoin(F.broadcast(coll.select("avg_len")))
    part = nano_score(F.col("w"), F.col("tf"), norm(F.col("len"), F.col("avg_len"), p))
    return rows.groupBy("query_id", "ord").agg(F.sum(part).alias("rel"))


def length_corrected(rows: DataFrame, terms: DataFrame, corpus: DataFrame, coll: DataFrame, len_corr: float, bounds: bool = True) -> DataFrame:
    """rel (and ub, where there is one) with the model's optional length component; its greatest value goes to the bound."""
    n = terms.groupBy("query_id").agg(F.count(F.lit(1)).alias("n_terms"))
    rows = rows.join(hinted(n), "query_id").join(corpus.select("ord", "len"), "ord").crossJoin(F.broadcast(coll.select("avg_len")))
    most = F.lit(float(NANO) * len_corr) * F.col("n_terms")
    extra = F.floor(most * (F.col("avg_len") - F.col("len")) / (F.col("avg_len") + F.col("len"))).cast("bigint")
    out = rows.withColumn("rel", F.col("rel") + extra)
    if bounds and "ub" in rows.columns:
        out = out.withColumn("ub", F.col("ub") + F.ceil(most).cast("bigint"))
    return out.drop("n_terms", "len", "avg_len")


def ranking(rows: DataFrame, k: int | None = 20, value: str = "rel") -> DataFrame:
    """query_id, doc_id, score, rank of the k best (all without k), ties by document."""
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc(value), "ord"))
    rows = rows.withColumn("rank", place)
    rows = rows if k is None else rows.filter(F.col("rank") <= k)
    return rows.select("query_id", (F.col("ord") - 1).alias("doc_id"), F.round(F.col(value) / F.lit(float(NANO)), 6).alias("score"), "rank")


def final_steps(rows: DataFrame, counts: DataFrame, p: SearchParams) -> DataFrame:
    """Adds f, the step at which an evaluated document (with pos and rel) becomes final; counts: all candidates by bound.

    A document is final once it is opened, at step pos, and once the next bound no longer beats it: after as many steps as there are
    relaxed bounds over its score. Counting these is one sorted pass over the counts and the scores at hand."""
    bounds = counts.select("query_id", (F.lit(float(p.alpha)) * F.col("ub")).alias("v"), F.lit(0 if p.ties == "total" else 1).alias("kind"), "n", F.lit(None).cast(rows.schema["ord"].dataType).alias("ord"), F.lit(None).cast("bigint").alias("pos"))
    own = rows.filter("rel is not null").select("query_id", F.col("rel").cast("double").alias("v"), F.lit(1 if p.ties == "total" else 0).alias("kind"), F.lit(0).cast("bigint").alias("n"), "ord", F.col("pos").cast("bigint").alias("pos"))
    over = F.sum("n").over(Window.partitionBy("query_id").orderBy(F.desc("v"), "kind").rowsBetween(Window.unboundedPreceding, 0))
    return bounds.union(own).withColumn("c", over).filter("ord is not null").select("query_id", "ord", "pos", F.greatest("pos", "c").alias("f"))


def _kth(steps: DataFrame, k: int) -> DataFrame:
    nth = F.row_number().over(Window.partitionBy("query_id").orderBy("f"))
    return steps.select("query_id", "f", nth.alias("nth")).filter(F.col("nth") <= k).groupBy("query_id").agg(F.max(F.when(F.col("nth") == k, F.col("f"))).alias("l_star"))


def opened_stop(opened: DataFrame, counts: DataFrame, p: SearchParams) -> DataFrame:
    """query_id, l_star from the documents opened so far: null where fewer than k of them can be final. It is the stop step if all places up
    to it have been opened."""
    return _kth(final_steps(opened, counts, p), p.k)


def stop_steps(evaluated: DataFrame, p: SearchParams, ks: list[int]) -> DataFrame:
    """query_id, k, l_star for each k of ks: documents opened one by one until k are final; all, where there are fewer than k.

    The best by score are final at some step, and so every stop is no later: only places up to there are looked at again."""
    counts, most = bound_counts(evaluated), max(ks)
    asked = counts.groupBy("query_id").agg(F.sum("n").alias("total")).withColumn("k", F.explode(F.array(*[F.lit(k) for k in ks])))
    stop = F.when(F.col("k") == 0, 0).otherwise(F.col("total"))
    if not most:
        return asked.select("query_id", "k", stop.cast("bigint").alias("l_star"))
    best = evaluated.filter("rel is not null").withColumn("nth", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("rel"), "pos"))).filter(F.col("nth") <= most)
    latest = final_steps(best, counts, p).groupBy("query_id").agg(F.max("f").alias("latest"))
    near = evaluated.join(hinted(latest), "query_id").filter("pos <= latest")
    nth = F.row_number().over(Window.partitionBy("query_id").orderBy("f"))
    steps = final_steps(near, counts, p).select("query_id", "f", nth.alias("k")).filter(F.col("k") <= most).filter(F.col("k").isin(ks))
    return asked.join(steps, ["query_id", "k"], "left").select("query_id", "k", F.coalesce("f", stop).cast("bigint").alias("l_star"))


def stop_step(evaluated: DataFrame, p: SearchParams, k: int | None = None) -> DataFrame:
    """query_id, l_star of one k."""
    return stop_steps(evaluated, p, [p.k if k is None else k]).select("query_id", "l_star")


def stop_trace(evaluated: DataFrame, p: SearchParams) -> DataFrame:
    """query_id, step, n_final: how many documents are final after each step."""
    steps = final_steps(evaluated, bound_counts(evaluated), p).groupBy("query_id", F.col("f").alias("step")).agg(F.count(F.lit(1)).alias("n"))
    total = F.sum("n").over(Window.partitionBy("query_id").orderBy("step").rowsBetween(Window.unboundedPreceding, 0))
    return steps.select("query_id", F.col("step").cast("bigint").alias("step"), total.alias("n_final"))
