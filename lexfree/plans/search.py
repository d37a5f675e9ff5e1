"""The index, and search over it: requests to ranked documents in two phases."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.chars import char_class
from ..operators import docfreq, querygen, scoring, signature, stats
from ..sources import tables
from .lineage import cut, hinted
from .params import BASELINE, DEFAULT_LAYOUT, SearchParams, SignatureLayout

TABLES = ("corpus", "slices", "code", "edges", "chars", "pairs", "coll")


@dataclass(frozen=True)
class Index:
    """corpus, slices and the code of the signature file, edge and character statistics, and constants of the collection."""

    corpus: DataFrame
    slices: DataFrame
    code: DataFrame
    edges: DataFrame
    chars: DataFrame
    pairs: DataFrame
    coll: DataFrame
    layout: SignatureLayout = DEFAULT_LAYOUT

    @staticmethod
    def build(docs: DataFrame, layout: SignatureLayout = DEFAULT_LAYOUT, spaced: bool = False) -> Index:
        """Registers a collection: nothing is segmented. The tables are written once; `save` gives them a place and layout of their own.
        Slices are stored Exp-Golomb coded where that is shorter. spaced: keeps the separated view too, which tf_mode token counts in."""
        docs = tables.dealt(docs)
        corpus = cut(tables.corpus(docs, keep_spaced=spaced))
        counts, code, rows = Index._signed(corpus, layout)
        c1, c2 = F.substring("feature", 1, 1), F.substring("feature", 2, 1)
        chars = counts.filter(F.length("feature") == 1).select(F.col("feature").alias("ch"), char_class("feature").alias("m"), "n")
        pairs = counts.filter(F.length("feature") == 2).select(F.col("feature").alias("pair"), c1.alias("c1"), c2.alias("c2"), char_class(c1).alias("m1"), char_class(c2).alias("m2"), "n")
        return Index(corpus, rows, code, cut(stats.with_edges(stats.text_edge_counts(docs))), cut(chars), cut(pairs), cut(stats.collection_stats(corpus)), layout)

    @staticmethod
    def _signed(corpus: DataFrame, layout: SignatureLayout) -> tuple[DataFrame, DataFrame, DataFrame]:
        """The census of features, the code, and the coded slices of a written corpus."""
        counts = cut(signature.census(corpus, layout))
        code = cut(signature.code_of(counts.select("feature", F.col("docs").alias("n")), layout))
        return counts, code, Index._sliced(corpus, code, layout)

    @staticmethod
    def _sliced(corpus: DataFrame, code: DataFrame, layout: SignatureLayout) -> DataFrame:
        known = signature.code_dict(code)
        made = signature.slices(signature.doc_bits(signature.doc_features(corpus, layout), code)) if known is None else signature.doc_slices(corpus, known, layout)
        return cut(signature.compress(made))

    def relaid(self, layout: SignatureLayout) -> Index:
        """The same collection under another layout: only the code and the slices are made anew. Characters and pairs are known; where places
        do not depend on counts, only trigrams are looked for in the bodies."""
        known = signature.code_dict(self.code)
        more = None if known is None or layout.placement != "hash" or self.layout.trigram_bits else self.code.select("feature")
        if more is not None and layout.trigram_bits:
            found = signature.trigrams(self.corpus, signature.alphabet(known))
            more = None if found is None else more.union(found)
        if more is None:
            _, code, rows = Index._signed(self.corpus, layout)
        else:
            code = cut(signature.code_hash(more, layout))
            rows = Index._sliced(self.corpus, code, layout)
        return replace(self, slices=rows, code=code, layout=layout)

    def save(self, path: str, files: int = 64) -> None:
        """Tables under a path. Slices lie by bucket, sorted by bit, so a probe reads the row groups of its bits; the corpus lies by ord,
        so opening candidates skips files."""
        for name in TABLES:
            df = getattr(self, name)
            if name == "slices":
                df = df.repartition(files, "bucket").sortWithinPartitions("bit", "bucket")
            elif name == "corpus":
                df = df.repartitionByRange(files, "ord").sortWithinPartitions("ord")
            df.write.mode("overwrite").option("parquet.block.size", 16 << 20).parquet(f"{path}/{name}")
        spark = self.corpus.sparkSession
        spark.createDataFrame([(json.dumps(asdict(self.layout)),)], "layout string").coalesce(1).write.mode("overwrite").json(f"{path}/layout")

    @staticmethod
    def load(spark: SparkSession, path: str) -> Index:
        layout = SignatureLayout(**json.loads(spark.read.json(f"{path}/layout").first()["layout"]))
        return Index(*[spark.read.parquet(f"{path}/{name}") for name in TABLES], layout)

    def estimates(self, terms: DataFrame, p: SearchParams) -> DataFrame:
        """Document frequencies without touching the slices."""
        ln = docfreq.occurrence_probability(terms, stats.char_probs(self.chars), stats.char_given_prev(self.pairs), stats.class_probs(self.chars), stats.char_in_class(self.chars), stats.class_transitions(self.pairs), p.df_form)
        return docfreq.df_estimate(ln, self.coll, p.df_scale)


@dataclass(frozen=True)
class SearchResult:
    """ranking: query_id, doc_id, score, rank. candidates: query_id, ord, ub, pos. opened: with rel. terms: with selected."""

    ranking: DataFrame
    counters: DataFrame
    candidates: DataFrame
    opened: DataFrame
    terms: DataFrame


def weigh_terms(index: Index, terms: DataFrame, p: SearchParams) -> tuple[DataFrame, DataFrame]:
    """Weighted terms with `selected`, and hits (term, ord) of those that are. Estimates pick the terms; then the signature file is
    probed for these alone, and its counts replace their estimates (policy hybrid)."""
    all_selected = p.beta == 1.0 and p.beta_mode != "printed"
    if p.df_policy == "signature" or all_selected and p.df_policy != "estimate":
        hits = cut(signature.probe(index.slices, signature.term_bits(terms, index.code, index.layout)))
        counted = scoring.weighted(terms, docfreq.df_signature(hits), index.coll, p.kq)
        if all_selected:
            return cut(counted.withColumn("selected", F.lit(True))), hits
        chosen = cut(scoring.select_terms(counted, p))
        return chosen, hits.join(hinted(chosen.filter("selected").select("term").distinct()), "term", "left_semi")
    chosen = cut(_guessed(index, terms, p))
    wanted = signature.term_bits(chosen.filter("selected").select("term"), index.code, index.layout)
    hits = cut(signature.probe(index.slices, wanted))
    if p.df_policy == "estimate":
        return chosen, hits
    return cut(_recounted(index, chosen, docfreq.df_signature(hits), p)), hits


def _guessed(index: Index, terms: DataFrame, p: SearchParams) -> DataFrame:
    return scoring.select_terms(scoring.weighted(terms, index.estimates(terms, p), index.coll, p.kq), p)


def _recounted(index: Index, chosen: DataFrame, dfs: DataFrame, p: SearchParams) -> DataFrame:
    """Weights with the signature file's counts (term, df) in place of the selected terms' estimates."""
    counted = dfs.select("term", F.col("df").cast("double").alias("seen"))
    known = chosen.join(hinted(counted), "term", "left").filter("not selected or seen is not null")
    rows = known.select("query_id", "term", "qf", F.when(F.col("selected"), F.col("seen")).otherwise(F.col("df")).alias("df"), "selected")
    rows = rows.crossJoin(F.broadcast(index.coll.select("n_docs"))).withColumn("idf", scoring.idf(F.col("df"), F.col("n_docs")))
    return rows.select("query_id", "term", "qf", "df", "idf", (F.col("idf") * scoring.query_weight(F.col("qf"), p.kq)).alias("w"), "selected")


def weigh_by(index: Index, terms: DataFrame, p: SearchParams, dfs: DataFrame) -> DataFrame:
    """The weighted terms of `weigh_terms` where the signature file's counts (term, df) of all terms are at hand."""
    all_selected = p.beta == 1.0 and p.beta_mode != "printed"
    if p.df_policy == "signature" or all_selected and p.df_policy != "estimate":
        counted = scoring.weighted(terms, dfs, index.coll, p.kq)
        return counted.withColumn("selected", F.lit(True)) if all_selected else scoring.select_terms(counted, p)
    chosen = _guessed(index, terms, p)
    return chosen if p.df_policy == "estimate" else _recounted(index, chosen, dfs, p)


@dataclass(frozen=True)
class Signal:
    """Something that only phase 2 knows of a document and adds to its score. rows: ord and signal, in nano-units, for documents that have
    any; most: the greatest value there is, which goes to every bound, so that the answer stays that of brute force."""

    rows: DataFrame
    most: int


def search(requests: DataFrame, index: Index, p: SearchParams = BASELINE, terms: DataFrame | None = None, scorer: Signal | None = None) -> SearchResult:
    """Ranks documents for a set of requests (query_id, request), or for terms (query_id, term, qf) made elsewhere. scorer: adds another
    signal to the scores of opened documents."""
    terms = cut(querygen.query_terms(requests, index.edges, p.threshold)) if terms is None else terms
    weights, hits = weigh_terms(index, terms, p)
    bounds = cut(scoring.upper_bounds(hits, weights, p, scorer.most if scorer else 0))
    counts = cut(scoring.bound_counts(bounds))
    totals = cut(counts.groupBy("query_id").agg(F.sum("n").alias("n_candidates")))
    opened, stop = evaluate(index, bounds, counts, totals, weights, p, scorer)
    answer = opened.join(hinted(stop), "query_id").filter("pos <= l_star")
    per_query = weights.groupBy("query_id").agg(F.count(F.lit(1)).alias("n_terms"), F.count_if("selected").alias("n_selected"))
    read = opened.groupBy("query_id").agg(F.count(F.lit(1)).alias("n_opened"))
    counters = per_query.join(totals, "query_id", "left").join(stop, "query_id", "left").join(read, "query_id", "left").na.fill(0)
    return SearchResult(scoring.ranking(answer, p.k), counters, bounds, opened, weights)


def evaluate(index: Index, bounds: DataFrame, counts: DataFrame, totals: DataFrame, weights: DataFrame, p: SearchParams, scorer: Signal | None = None) -> tuple[DataFrame, DataFrame]:
    """Opens at least the documents up to the stop step, by one of three strategies; the opened documents, and query_id and l_star.

    exhaustive: all. rounds: `growth` times as many of each ranking in every round, until it has its k final documents; a ranking of n
    candidates takes log(n / k) rounds, and only rankings that are not done go on. two_shot: the first round's k-th best score says
    which others can still matter, and these are opened at once. No strategy ranks more candidates than it opens."""
    wanted = totals.select("query_id", F.lit(0).cast("bigint").alias("low"), "n_candidates")  # totals: a written table, as are bounds and counts
    open_ = lambda rows: cut(scoring.open_documents(cut(rows), index.corpus, weights, index.coll, p, scorer.rows if scorer else None))
    if p.k == 0:
        none = scoring.heads(bounds, counts, wanted.select("query_id", "low", F.lit(0).cast("bigint").alias("high")))
        return open_(none), totals.select("query_id", F.lit(0).cast("bigint").alias("l_star"))
    high = max(p.growth * p.k, 1)
    reach = F.col("n_candidates") if p.strategy == "exhaustive" else F.least(F.lit(high).cast("bigint"), F.col("n_candidates"))
    wanted = wanted.select("query_id", "low", reach.alias("high"))
    opened, done = None, None
    while True:
        step = open_(scoring.heads(bounds, counts, wanted))
        opened = step if opened is None else opened.unionByName(step)
        stop = scoring.opened_stop(opened.join(hinted(wanted.select("query_id")), "query_id", "left_semi"), counts, p)
        state = cut(wanted.join(totals, "query_id").join(stop, "query_id", "left"))
        ended = state.filter("l_star <= high OR high >= n_candidates").select("query_id", F.least(F.coalesce("l_star", "n_candidates"), "n_candidates").alias("l_star"))
        done = ended if done is None else done.unionByName(ended)
        more = state.filter("NOT (coalesce(l_star <= high, false) OR high >= n_candidates)")
        if more.isEmpty():
            return opened, cut(done)
        # a stop step that the documents opened so far allow is no later than it; two shots go there at once
        further = F.coalesce("l_star", "n_candidates") if p.strategy == "two_shot" else F.least(F.coalesce("l_star", "n_candidates"), F.col("high") * p.growth)
        wanted = cut(more.select("query_id", F.col("high").alias("low"), further.alias("high")))
