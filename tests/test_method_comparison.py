"""The comparison of methods makes no row for each word of a document, and its parts give what the row-wise operators give."""

import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from lexfree.operators import baselines, blocks
from lexfree.plans import workbench
from lexfree.plans.params import BASELINE
from lexfree.plans.registry import _QUERIES
from lexfree.plans.workbench import Workbench
from lexfree.sources import tables


@pytest.fixture(scope="module")
def bench(spark):
    return Workbench(spark, SMALL)


def rows(df, *cols):
    return sorted(map(tuple, df.select(*cols).collect() if cols else df.collect()))


def test_no_row_for_each_word(bench, monkeypatch):
    monkeypatch.setattr(workbench, "search", None)
    monkeypatch.setattr(baselines, "postings", None)
    assert _QUERIES["w_method_comparison"](bench).count() == 121
    assert "words" not in bench._kept


@pytest.mark.parametrize("most", [0, 50, 1_000_000])
def test_cosine_of_common_and_rare_words(spark, bench, monkeypatch, most):
    """Whether the weights of all words, of some or of none go to every task, cosines are those of rows."""
    monkeypatch.setattr(blocks, "MOST_WORDS", most)
    made = Workbench(spark, SMALL)
    want = baselines.cosine_rank(baselines.postings(bench.words, bench.corpus), bench.word_terms, bench.index().coll)
    assert rows(made.cosine_rank()) == rows(want)


def test_census_of_one_pass(spark, bench):
    """The weights of all words are alike from the pass over the files and from a pass of their own."""
    a, b = Workbench(spark, SMALL), Workbench(spark, SMALL)
    a.make_word_files(["exact", "leveled"])
    assert rows(a.word_weights, "term", "df", "idf") == rows(b.word_weights, "term", "df", "idf")
    df = bench.words.select("doc_id", "word").distinct().groupBy("word").count()
    assert rows(a.word_weights, "term", "df") == rows(df)


def test_searches_by_blocks(bench):
    for p in (BASELINE, BASELINE.but(threshold=1.0)):
        assert rows(bench.answer(p), "query_id", "doc_id", "score", "rank") == rows(bench.search(p).ranking, "query_id", "doc_id", "score", "rank")


def test_passages_found_in_texts(spark):
    """Passages stand anywhere in a text, also inside its words; odd blanks, empty passages and missing texts."""
    texts = ["one two three", "xone two threey", "one  two three", "two", None, "", " two ", "one two\nthree", "three one two threes two", "é漢 b é漢"]
    passages = ["one two three", "two", "", " ", " two ", "e two t", None, "one  two", "漢 b é", "one two\nthree"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    benchmark = spark.createDataFrame(list(enumerate(passages)), "item_id bigint, text string")
    want = docs.join(benchmark.select("item_id", F.col("text").alias("p")), F.contains("text", "p")).select("item_id", "doc_id", F.lit(1))
    assert rows(tables.qrels(docs, benchmark), "query_id", "doc_id", "grade") == rows(want)
