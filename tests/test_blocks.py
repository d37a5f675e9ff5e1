"""Queries over larger tables keep no row for each (term, document) or (request, document), and give what the row-wise operators give."""

import re
from collections import Counter
from operator import add

import numpy as np
import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from lexfree.functions import chars
from lexfree.operators import blocks, measures, scoring, signature, stats
from lexfree.plans.params import BASELINE, COMBINED
from lexfree.plans.registry import _QUERIES
from lexfree.plans.workbench import Workbench
from lexfree.sources import tables

ROWWISE = {"hits", "tfs", "evaluated", "wordbits"}
NAMES = [
    "block_tf_rank",
    "w_lambda_tightness",
    "w_p_candidates",
    "w_p_opened",
    "w_p_recall_precision",
    "w_p_gain",
    "leveled_rank",
    "description_rank",
    "trigram_rank",
    "w_method_comparison",
    "prerank",
    "boolean_and",
    "false_drops_balanced",
    "false_drops_trigrams",
    "false_drops_wide",
    "interpolated_rp",
    "overlap_at_k",
    "search_counters",
    "search_exhaustive",
    "search_length_corrected",
    "search_tokens",
    "w_beta_candidates",
    "w_combined_candidates",
    "w_gamma_opened",
]


@pytest.fixture(scope="module")
def bench(spark):
    return Workbench(spark, SMALL)


def rows(df, *cols):
    return sorted(map(tuple, df.select(*cols).collect() if cols else df.collect()))


@pytest.mark.parametrize("name", NAMES)
def test_no_row_for_each_term_and_document(bench, name):
    assert not _QUERIES[name](bench).isEmpty()
    assert not {k if isinstance(k, str) else k[0] for k in bench._kept} & ROWWISE


def test_blocks_equal_rows(spark):
    """Bounds, scores, places, stop steps, ranks and hits of both ways, for several settings."""
    a, b = Workbench(spark, SMALL), Workbench(spark, SMALL)
    tfs = b.tfs()
    counted = a.file_of(0.05, a.terms()).counts()
    assert rows(counted, "term", "df", "n_true") == rows(tfs.groupBy("term").agg(F.count(F.lit(1)).alias("df"), F.count_if(F.col("tf") > 0).alias("n_true")))
    for p in (BASELINE.but(kd=2.0, lam=1.0), COMBINED.but(k=5, ties="first"), BASELINE.but(beta=0.25, beta_mode="discard")):
        done, places = b.evaluated(p), a.places(p)
        assert rows(places.rows(), "query_id", "ord", "ub", "pos", "rel") == rows(done, "query_id", "ord", "ub", "pos", "rel")
        assert rows(places.frame(places.stops(p, [p.k])[p.k], "l_star")) == rows(scoring.stop_step(done, p))
        assert rows(a.full_levels(p)) == rows(measures.interpolated(measures.recall_precision(scoring.ranking(done, None), b.qrels), b.qrels))
        assert rows(a.tightness(p)) == rows(measures.tightness(done))
        assert rows(a.candidates(p), "query_id", "candidates") == rows(done.groupBy("query_id").count())


def test_blocks_split_and_join(spark, monkeypatch):
    """Places count on over rows of a block, blocks and pieces; frequencies over 65,535 fit."""
    monkeypatch.setattr(blocks, "ROW", 64)
    corpus = spark.range(1, 1301).select(F.col("id").alias("ord"), F.when(F.col("id") == 700, F.repeat(F.lit("ab"), 70_000)).otherwise(F.lit("abc")).alias("words"), F.lit(3).cast("bigint").alias("len"))
    file = blocks.word_file(corpus.withColumn("words", F.split(F.regexp_replace("words", "(..)", "$1 "), " ")), None, ["ab", "c"], "exact")
    weights = spark.createDataFrame([(7, "ab", 1.0), (7, "c", 0.5)], "query_id bigint, term string, w double")
    found = blocks.Places(file, blocks.asked(weights, file.terms, 3.0, BASELINE)).rows().orderBy("pos").collect()
    assert [r["pos"] for r in found] == list(range(1, 1301)) and [r["ord"] for r in found] == [*range(1, 700), *range(701, 1301), 700]
    assert {r["rel"] for r in found if r["ord"] == 700} == {int(1e9 * (70000 / (0.5 * (0.2 * 3 / 3.0 + 0.8) + 70000)))}


def letters(text):
    table = np.zeros(0x110000, bool)
    table[list(map(ord, text))] = True
    return np.packbits(table)


def test_all_terms_counted_at_once():
    """Frequencies are those of str.count, with terms that overlap themselves, texts that end inside a term, and terms too long for a number."""
    terms = ["a", "aa", "aba", "b", "bc", "cab", "é漢", "abcabcabcabcabcabcabcabcabcabcabcabcabcabcabcabcabcabcabc", "zz" * 20]
    texts = ["", "aaaa", "abababa", "a", "bcab", "cab", "xé漢é漢", "abc" * 40, "aaxaa aaa", "z" * 130, "qqq"]
    every = np.ones((len(texts), len(terms)), bool)
    assert (blocks._counting(terms)(texts, every) == [[x.count(t) for t in terms] for x in texts]).all()
    apart = ["", "aaaa aa,aa", "aba.a b b1b", "aa", "aba aba", "é漢 é漢x", "abc" * 19 + " " + "abc" * 19, "zz" * 20 + "z"]
    words = [re.findall("[a-zé漢]+", x) for x in apart]
    assert (blocks._counting(terms, letters("abcdefghijklmnopqrstuvwxyzé漢"))(apart, every) == [[w.count(t) for t in terms] for w in words]).all()


def test_words_counted_as_made(spark, monkeypatch):
    """Mode token does not make words, and counts what they would be."""
    made = Workbench(spark, SMALL)
    words = made.docs.select((F.col("doc_id") + 1).alias("ord"), F.explode(chars.words_of("text")).alias("term")).groupBy("term").agg(F.countDistinct("ord").alias("n_true"))
    monkeypatch.setattr(chars, "words_of", None)
    monkeypatch.setattr(blocks, "words_of", None, raising=False)
    found = made.file_of(0.05, made.terms(), tf_mode="token").counts().filter("n_true > 0")
    assert rows(found, "term", "n_true") == rows(words.join(made.terms().select("term").distinct(), "term"), "term", "n_true")


def test_one_pass_for_all_gammas(spark):
    """Gamma moves all bounds of a request alike: places are made once, and stop steps are those of each setting alone."""
    a, b = Workbench(spark, SMALL), Workbench(spark, SMALL)
    assert not _QUERIES["w_gamma_opened"](a).isEmpty()
    assert sum(k[0] == "places" for k in a._kept) == 1
    settings = [BASELINE.but(beta=0.5, gamma=1.0), BASELINE.but(beta=0.5, gamma=0.1, alpha=0.5, k=5), BASELINE.but(beta=0.5, gamma=0.01, ties="first", k=0)]
    for p, found in zip(settings, a.stops_of(settings)):
        assert rows(found, "query_id", "l_star") == rows(scoring.stop_step(b.evaluated(p), p), "query_id", "l_star")


def test_statistics_of_texts_in_pieces(spark, monkeypatch):
    """The census and the edges of words, counted by tables, are those of the characters and words one by one."""
    texts = ["", None, "Ab, ab1c d", "éa 漢字 漢", "x" * 50, "a1b2", "\U00010400x y", " ", "no end"]
    docs = spark.createDataFrame(list(enumerate(texts * 30)), "doc_id bigint, text string").repartition(2)
    monkeypatch.setattr(stats, "PIECE", 40)
    assert rows(stats.text_edge_counts(docs), "ch", "n", "n_head", "n_tail") == rows(stats.edge_counts(tables.spaced_words(docs)), "ch", "n", "n_head", "n_tail")
    corpus = docs.select((F.col("doc_id") + 1).alias("ord"), chars.run_on("text").alias("body"))
    bodies = [r["body"] for r in corpus.collect()]
    grams = [[*x, *map(add, x, x[1:])] for x in bodies]
    n, seen = Counter(g for x in grams for g in x), Counter(g for x in grams for g in set(x))
    assert {r["feature"]: (r["n"], r["docs"]) for r in signature.census(corpus).collect()} == {g: (n[g], seen[g]) for g in n}
    for cells in (signature.CELLS, 10):
        monkeypatch.setattr(signature, "CELLS", cells)
        n2, seen2, at, known = Counter(), Counter(), np.full(0x110000, -1, np.int32), []
        for i in range(0, len(bodies), 7):
            signature._count_pieces(bodies[i : i + 7], at, known, n2, seen2)
        assert (n2, seen2) == (n, seen)
