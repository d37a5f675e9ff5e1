"""What many queries over one set of tables share: the index, terms, hits and frequencies, each made once for a session."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.chars import run_on, words_of
from ..operators import baselines, blocks, docfreq, measures, querygen, scoring, signature, stats
from ..sources import tables
from .lineage import cut, delete
from .params import BASELINE, DEFAULT_LAYOUT, SearchParams, SignatureLayout
from .search import Index, SearchResult, Signal, search, weigh_by, weigh_terms

_BENCHES: dict[tuple[str, str], Workbench] = {}


def _of_evaluated(p: SearchParams) -> tuple:
    return ("evaluated", p.threshold, p.kd, p.lam, p.kq, p.beta, p.beta_mode, p.gamma, p.df_policy, p.df_form, p.df_scale, p.len_corr, p.tf_mode)


def workbench(spark: SparkSession, sf_dir: str) -> Workbench:
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _BENCHES:
        _BENCHES[key] = Workbench(spark, sf_dir)
    return _BENCHES[key]


class Workbench:
    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir, self._kept = spark, sf_dir, {}

    def kept(self, key, make) -> DataFrame:
        """An often used table, written on first use."""
        if key not in self._kept:
            self._kept[key] = cut(make())
        return self._kept[key]

    def table(self, name: str) -> DataFrame:
        return tables.read(self.spark, self.sf_dir, name)

    @property
    def docs(self) -> DataFrame:
        if "docs" not in self._kept:
            self._kept["docs"] = tables.dealt(self.table("documents"))
        return self._kept["docs"]

    @property
    def benchmark(self) -> DataFrame:
        return self.table("benchmark")

    def index(self, layout: SignatureLayout = DEFAULT_LAYOUT, spaced: bool = False) -> Index:
        if ("index", layout, spaced) not in self._kept:
            other = layout != DEFAULT_LAYOUT and not spaced
            self._kept["index", layout, spaced] = self.index().relaid(layout) if other else Index.build(self.table("documents"), layout, spaced)
        return self._kept["index", layout, spaced]

    @property
    def corpus(self) -> DataFrame:
        return self.index().corpus

    @property
    def words(self) -> DataFrame:
        return self.kept("words", lambda: tables.spaced_words(self.docs))

    @property
    def requests(self) -> DataFrame:
        return tables.requests(self.benchmark)

    @property
    def qrels(self) -> DataFrame:
        return self.kept("qrels", lambda: tables.qrels(self.docs, self.benchmark))

    def features(self, layout: SignatureLayout = DEFAULT_LAYOUT) -> DataFrame:
        return signature.doc_features(self.corpus, layout)

    def bits(self, layout: SignatureLayout = DEFAULT_LAYOUT) -> DataFrame:
        return self.kept(("bits", layout), lambda: signature.doc_bits(self.features(layout), self.index(layout).code))

    @property
    def compounds(self) -> DataFrame:
        return querygen.compounds(self.requests)

    @property
    def probs(self) -> DataFrame:
        return querygen.break_probs(self.compounds, self.index().edges)

    def terms(self, threshold: float = 0.05) -> DataFrame:
        return self.kept(("terms", threshold), lambda: querygen.query_terms(self.requests, self.index().edges, threshold))

    @property
    def word_terms(self) -> DataFrame:
        return self.kept("word_terms", lambda: querygen.word_terms(tables.request_truth(self.benchmark)))

    def hits_of(self, key, terms: DataFrame, layout: SignatureLayout = DEFAULT_LAYOUT) -> DataFrame:
        index = self.index(layout)
        return self.kept(("hits", key, layout), lambda: signature.probe(index.slices, signature.term_bits(terms, index.code, layout)))

    def tfs_of(self, key, terms: DataFrame, layout: SignatureLayout = DEFAULT_LAYOUT, tf_mode: str = "substring") -> DataFrame:
        return self.kept(("tfs", key, layout, tf_mode), lambda: scoring.term_freqs(self.hits_of(key, terms, layout), self.counted_in(tf_mode, layout), tf_mode))

    def counted_in(self, tf_mode: str, layout: SignatureLayout = DEFAULT_LAYOUT) -> DataFrame:
        """The corpus in which frequencies are counted: mode token needs the spaced view."""
        return tables.corpus(self.docs, keep_spaced=True) if tf_mode == "token" else self.index(layout).corpus

    def hits(self, threshold: float = 0.05, layout: SignatureLayout = DEFAULT_LAYOUT) -> DataFrame:
        return self.hits_of(threshold, self.terms(threshold), layout)

    def tfs(self, threshold: float = 0.05, layout: SignatureLayout = DEFAULT_LAYOUT, tf_mode: str = "substring") -> DataFrame:
        return self.tfs_of(threshold, self.terms(threshold), layout, tf_mode)

    def weights(self, p: SearchParams = BASELINE) -> DataFrame:
        dfs = docfreq.df_signature(self.hits(p.threshold))
        return self.kept(("weights", p.threshold, p.kq), lambda: scoring.weighted(self.terms(p.threshold), dfs, self.index().coll, p.kq))

    def evaluated(self, p: SearchParams = BASELINE) -> DataFrame:
        """query_id, ord, ub, pos, rel of all candidates: what the cost of every stop test is read from."""

        def make() -> DataFrame:
            if p.beta == 1.0 and p.beta_mode != "printed" and p.df_policy != "estimate":
                weights, hits = self.weights(p).withColumn("selected", F.lit(True)), self.hits(p.threshold)
            else:
                weights, hits = weigh_terms(self.index(), self.terms(p.threshold), p)
            cands = scoring.prerank(scoring.upper_bounds(hits, weights, p))
            rel = scoring.scores(self.tfs(p.threshold, tf_mode=p.tf_mode), weights, self.index().coll, p)
            rows = cands.join(rel, ["query_id", "ord"], "left").withColumn("rel", F.coalesce("rel", F.lit(0).cast("bigint")))
            if p.len_corr:
                rows = scoring.length_corrected(rows, weights, self.corpus, self.index().coll, p.len_corr, bounds=False)  # the bounds have it
            return rows.select("query_id", "ord", "ub", "pos", "rel")

        return self.kept(_of_evaluated(p), make)

    # ---- the same by blocks of documents, for batches of requests that every task can hold; None for others ----

    def once(self, key, make):
        """What make gives on first use."""
        if key not in self._kept:
            self._kept[key] = make()
        return self._kept[key]

    def file_of(self, key, terms: DataFrame, layout: SignatureLayout = DEFAULT_LAYOUT, tf_mode: str = "substring") -> blocks.TermFile | None:
        def make() -> blocks.TermFile | None:
            listed, index = blocks.term_list(terms), self.index(layout)
            return None if listed is None else blocks.signature_file(index.slices, signature.term_bits(terms, index.code, layout), self.counted_in(tf_mode, layout), listed, tf_mode)

        return self.once(("file", key, layout, tf_mode), make)

    @property
    def word_lists(self) -> DataFrame:
        """ord, words, len of separated text."""
        return self.docs.select((F.col("doc_id") + 1).alias("ord"), words_of("text").alias("words"), F.length(run_on("text")).cast("bigint").alias("len"))

    def word_file(self, kind: str) -> blocks.TermFile | None:
        """The words of requests looked up in an inverted file, a word signature file, or one for each frequency."""

        def make() -> blocks.TermFile | None:
            listed = blocks.term_list(self.word_terms)
            return None if listed is None else blocks.word_file(self.word_lists, signature.word_term_bits(self.word_terms), listed, kind)

        return self.once(("wordfile", kind), make)

    def make_word_files(self, kinds: list[str]) -> None:
        """Makes those that are not there yet, and the weights of all words, in one pass over the texts."""
        kinds, listed = [kind for kind in kinds if ("wordfile", kind) not in self._kept], blocks.term_list(self.word_terms)
        if kinds and listed is not None:
            files, census = blocks.word_files(self.word_lists, signature.word_term_bits(self.word_terms), listed, kinds, census=True)
            self._kept |= {("wordfile", kind): file for kind, file in files.items()}
            self.kept("word_weights", lambda: self._weighed_words(census))

    def cosine_rank(self, k: int = 20) -> DataFrame:
        """Ranking by the cosine of word vectors."""
        file = self.word_file("exact")
        rows = None if file is None else blocks.cosine_best(file, self.word_norms, self.word_weights, self.word_terms, k)
        return baselines.cosine_rank(baselines.postings(self.words, self.corpus), self.word_terms, self.index().coll, k) if rows is None else baselines.cosine_ranking(rows, k)

    @property
    def word_weights(self) -> DataFrame:
        """term, df, idf of all words."""
        return self.kept("word_weights", lambda: self._weighed_words(blocks.word_census(self.word_lists)))

    def _weighed_words(self, census: DataFrame) -> DataFrame:
        rows = census.crossJoin(F.broadcast(self.index().coll.select("n_docs")))
        return rows.select("term", "df", scoring.idf(F.col("df"), F.col("n_docs")).alias("idf"))

    @property
    def word_norms(self) -> DataFrame:
        return self.kept("word_norms", lambda: blocks.word_norms(self.word_lists, self.word_weights))

    def asked(self, file: blocks.TermFile | None, weights: DataFrame, p: SearchParams) -> blocks.Asked | None:
        return None if file is None else blocks.asked(weights, file.terms, self.once("avg_len", lambda: self.index().coll.first()["avg_len"]), p)

    def counts(self, key, file: blocks.TermFile) -> DataFrame:
        return self.kept(("counts", key), file.counts)

    def places(self, p: SearchParams) -> blocks.Places | None:
        def make() -> blocks.Places | None:
            file = self.file_of(p.threshold, self.terms(p.threshold), tf_mode=p.tf_mode)
            if file is None:
                return None
            a = self.asked(file, self.weighed(p), p)
            found = None if a is None else blocks.Places(file, a)
            return found if found is not None and found.bounds is not None else None

        return self.once(("places", *_of_evaluated(p)), make)

    def weighed(self, p: SearchParams) -> DataFrame:
        """query_id, term, qf, df, idf, w, selected: as `weigh_terms`, with the counts of the term file."""
        terms, file = self.terms(p.threshold), self.file_of(p.threshold, self.terms(p.threshold), tf_mode=p.tf_mode)
        dfs = self.counts((p.threshold, p.tf_mode), file).select("term", "df")
        return self.kept(("weighed", p.threshold, p.kq, p.beta, p.beta_mode, p.df_policy, p.df_form, p.df_scale, p.tf_mode), lambda: weigh_by(self.index(), terms, p, dfs))

    def candidates(self, p: SearchParams) -> DataFrame:
        """query_id, candidates of the requests that have any."""
        file = self.file_of(p.threshold, self.terms(p.threshold), tf_mode=p.tf_mode)
        a = None if file is None else self.asked(file, self.weighed(p), p)
        if a is None:
            return self.evaluated(p).groupBy("query_id").agg(F.count(F.lit(1)).alias("candidates"))
        return blocks.candidates(file, a).withColumnRenamed("n_candidates", "candidates")

    def candidates_of(self, settings: list[SearchParams]) -> list[DataFrame]:
        """... for many settings; those over one term file are counted in one pass."""
        out: dict[int, DataFrame] = {}
        groups: dict[tuple, list[int]] = {}
        for i, p in enumerate(settings):
            groups.setdefault((p.threshold, p.tf_mode), []).append(i)
        for some in groups.values():
            p = settings[some[0]]
            file = self.file_of(p.threshold, self.terms(p.threshold), tf_mode=p.tf_mode)
            held = [None if file is None else self.asked(file, self.weighed(settings[i]), settings[i]) for i in some]
            if any(a is None for a in held):
                out |= {i: self.candidates(settings[i]) for i in some}
                continue
            found = blocks.candidates_of_all(file, held)
            out |= {i: self.spark.createDataFrame(list(x.items()), "query_id bigint, candidates bigint") for i, x in zip(some, found)}
        return [out[i] for i in range(len(settings))]

    def tightness(self, p: SearchParams) -> DataFrame:
        file = self.file_of(p.threshold, self.terms(p.threshold), tf_mode=p.tf_mode)
        a = None if file is None else self.asked(file, self.weighed(p), p)
        return measures.tightness(self.evaluated(p)) if a is None else blocks.tightness(file, a)

    def full_levels(self, p: SearchParams) -> DataFrame:
        """Interpolated precision of the ranking of all candidates."""
        file = self.file_of(p.threshold, self.terms(p.threshold), tf_mode=p.tf_mode)
        a = None if file is None else self.asked(file, self.weighed(p), p)
        ranks = None if a is None else blocks.judged_ranks(file, a, self.qrels)
        rp = measures.recall_precision(scoring.ranking(self.evaluated(p), None), self.qrels) if ranks is None else measures.at_judged(ranks, self.qrels)
        return measures.interpolated(rp, self.qrels)

    def frequency_rank(self, key, file: blocks.TermFile | None, terms: DataFrame, k: int = 20, value: str = "rel") -> DataFrame | None:
        """Ranking of all documents of a term file by frequencies, or by bounds alone, without early stop."""
        if file is None:
            return None
        a = self.asked(file, scoring.weighted(terms, self.counts(key, file).select("term", "df"), self.index().coll, BASELINE.kq), BASELINE)
        return None if a is None else scoring.ranking(blocks.best(file, a, k, value), k, value)

    def forget(self, p: SearchParams) -> None:
        """Drops the table of evaluated candidates of p, for sweeps over many settings."""
        df = self._kept.pop(_of_evaluated(p), None)
        for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()} if df is not None else ():
            delete(self.spark, folder)

    def stops(self, p: SearchParams) -> DataFrame:
        places = self.places(p)
        if places is not None:
            return places.frame(places.stops(p, [p.k])[p.k], "l_star")
        return scoring.stop_step(self.evaluated(p), p)

    def stops_of(self, settings: list[SearchParams]) -> list[DataFrame]:
        """... for many settings; those that rank the same candidates alike are tested in one pass."""
        out: dict[int, DataFrame] = {}
        groups: dict[SearchParams, list[int]] = {}
        for i, p in enumerate(settings):
            groups.setdefault(p.but(gamma=1.0, alpha=1.0, ties="total", k=0), []).append(i)
        for some in groups.values():
            places = self.places(settings[some[0]])
            if places is None:
                out |= {i: self.stops(settings[i]) for i in some}
                continue
            found = places.stops_of([settings[i] for i in some], sorted({settings[i].k for i in some}))
            out |= {i: places.frame(x[settings[i].k], "l_star") for i, x in zip(some, found)}
        return [out[i] for i in range(len(settings))]

    def answer(self, p: SearchParams) -> DataFrame:
        """The ranking that the stop test leads to."""
        places = self.places(p)
        if places is not None:
            return self.kept(("answer", p), lambda: scoring.ranking(places.answer(p, places.stops(p, [p.k])[p.k]), p.k))
        rows = self.evaluated(p).join(self.stops(p), "query_id").filter("pos <= l_star")
        return scoring.ranking(rows, p.k)

    def search(self, p: SearchParams = BASELINE, scorer: Signal | None = None) -> SearchResult:
        return search(self.requests, self.index(spaced=p.tf_mode == "token"), p, terms=self.terms(p.threshold), scorer=scorer)

    def counters(self, p: SearchParams = BASELINE) -> DataFrame:
        """query_id, n_terms, n_selected, n_candidates, l_star of every request with weighted terms."""
        places = self.places(p)
        if places is None:
            return self.search(p).counters.drop("n_opened")
        per_query = self.weighed(p).groupBy("query_id").agg(F.count(F.lit(1)).alias("n_terms"), F.count_if("selected").alias("n_selected"))
        rows = places.frame(places.totals(), "n_candidates").join(self.stops(p), "query_id")
        return per_query.join(F.broadcast(rows), "query_id", "left").na.fill(0)

    def calibrated(self) -> float:
        """The threshold that suits the collection's alphabet and these requests."""
        return querygen.calibrated_threshold(self.compounds, self.probs).first()["threshold"]

    def edge_counts(self, docs: DataFrame) -> DataFrame:
        return stats.edge_counts(tables.spaced_words(docs))


def swept(values: list, make) -> DataFrame:
    """Rows of make(value) for each value, named by it."""
    return reduce(DataFrame.unionByName, [make(v).select(F.lit(float(v)).alias("setting"), "*") for v in values])
