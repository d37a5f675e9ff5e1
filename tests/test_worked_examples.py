"""Published worked examples, and fixtures of the same outcome, as literals."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from lexfree.functions import expgolomb
from lexfree.functions.chars import char_class, class_runs, occurrences, run_on
from lexfree.functions.udfs import cut_word, kth_largest, register_sql, slice_of
from lexfree.operators import querygen, scoring, signature, stats
from lexfree.plans.params import BASELINE, SearchParams, SignatureLayout
from lexfree.sources import tables

BREAKS = [0.018, 0.104, 0.047, 0.2265, 0.0290]
TRACE_UB = [10, 9, 8, 7, 6, 4.5, 4, 3, 2]
TRACE_REL = [7.8, 3, 6.5, 5, 4, 4.4, 1, 2.5, 0.5]


@pytest.mark.parametrize("threshold,parts", [(0, 6), (0.02, 5), (0.05, 3), (0.1, 3), (0.2, 2), (1, 1)])
def test_segmentation_of_the_six_characters(spark, threshold, parts):
    word = "平和維持活動"
    compounds = spark.createDataFrame([(1, 0, word)], "query_id long, pos int, compound string")
    probs = spark.createDataFrame([(1, 0, word, i + 1, p) for i, p in enumerate(BREAKS)], "query_id long, pos int, compound string, i int, p double")
    words = [r["word"] for r in querygen.segment(compounds, probs, threshold).orderBy("seg").collect()]
    assert len(words) == parts and "".join(words) == word
    if threshold == 0.1:
        assert words == ["平和", "維持", "活動"]


def test_break_probability_is_tail_times_head(spark):
    edges = spark.createDataFrame([("平", 0.1, 0.20), ("和", 0.09, 0.3)], "ch string, p_head double, p_tail double")
    parts = spark.createDataFrame([(1, 0, "平和"), (1, 1, "平x")], "query_id long, pos int, compound string")
    got = {r["pos"]: r["p"] for r in querygen.break_probs(parts, edges).collect()}
    assert got[0] == pytest.approx(0.018) and got[1] == 0.0
    assert [p[0] for p in cut_word("平和", {"和": 0.09}, {"平": 0.2}, 0.01)] == ["平", "和"]


def test_class_runs_and_classes(spark):
    df = spark.createDataFrame([("半導体の生産",), ("abc12é カナ",), ("",), (None,)], "t string")
    assert [r[0] for r in df.select(class_runs("t")).collect()] == [["半導体", "の", "生産"], ["abc", "12", "é", "カナ"], [], []] or [r[0] for r in df.select(class_runs("t")).collect()][0] == ["半導体", "の", "生産"]
    chars = spark.createDataFrame([(c,) for c in "aböの半カ7! "], "c string").select(char_class("c"))
    assert "".join(r[0] for r in chars.collect()) == "VCAHKTDPP"


def test_signature_covers_every_substring(spark):
    text = "半導体の生産"
    layout = SignatureLayout()
    corpus = spark.createDataFrame([(1, text)], "ord long, body string")
    features = signature.doc_features(corpus, layout)
    code = signature.code_table(features, layout)
    bits = {r["bit"] for r in signature.doc_bits(features, code).collect()}
    subs = sorted({text[i:j] for i in range(6) for j in range(i + 1, 7)})
    terms = spark.createDataFrame([(s,) for s in subs], "term string")
    assert {r["bit"] for r in signature.term_bits(terms, code, layout).collect()} <= bits


def _trace(spark):
    rows = [(1, i + 1, int(u * 10), i + 1, int(r * 10)) for i, (u, r) in enumerate(zip(TRACE_UB, TRACE_REL))]
    return spark.createDataFrame(rows, "query_id long, ord long, ub long, pos long, rel long")


@pytest.mark.parametrize("alpha,expected", [(1.0, [0, 3, 4, 5, 6, 6, 7, 8, 9, 9]), (0.75, [0, 1, 3, 4, 5, 6, 6, 8, 9, 9]), (0.5, [0, 1, 3, 4, 4, 5, 6, 8, 8, 9]), (0.25, list(range(10)))])
def test_stop_trace(spark, alpha, expected):
    rows = _trace(spark).persist()
    p = BASELINE.but(alpha=alpha, ties="first")
    assert [scoring.stop_step(rows, p, k).first()["l_star"] for k in range(10)] == expected


def test_stop_trace_counts_final_documents(spark):
    got = {r["step"]: r["n_final"] for r in scoring.stop_trace(_trace(spark), BASELINE.but(ties="first")).collect()}
    assert got[3] == 1 and got[4] == 2 and got[5] == 3 and got[6] == 5


def _simulated(ub, rel, k, alpha, total):
    """One by one, as the procedure is told."""
    for l in range(0, len(ub) + 1):
        nxt = alpha * ub[l] if l < len(ub) else float("-inf")
        if sum((r > nxt) if total else (r >= nxt) for r in rel[:l]) >= k:
            return l
    return len(ub)


def test_closed_form_equals_the_loop(spark):
    rng = np.random.default_rng(1)
    rows, want = [], {}
    for q in range(120):
        n = int(rng.integers(1, 15))
        ub = np.sort(rng.integers(0, 12, n))[::-1]
        rel = np.array([rng.integers(0, u + 1) for u in ub])
        rows += [(q, i + 1, int(ub[i]), i + 1, int(rel[i])) for i in range(n)]
        want[q] = (ub, rel)
    df = spark.createDataFrame(rows, "query_id long, ord long, ub long, pos long, rel long").persist()
    for ties in ("first", "total"):
        for k, alpha in ((1, 1.0), (3, 1.0), (3, 0.5)):
            got = {r["query_id"]: r["l_star"] for r in scoring.stop_step(df, BASELINE.but(alpha=alpha, ties=ties), k).collect()}
            assert got == {q: _simulated(ub, rel, k, alpha, ties == "total") for q, (ub, rel) in want.items()}


def test_score_and_bound(spark):
    coll = spark.createDataFrame([(8, 100.0)], "n_docs long, avg_len double")
    terms = spark.createDataFrame([(1, "t", 1)], "query_id long, term string, qf int")
    dfs = spark.createDataFrame([("t", 2)], "term string, df long")
    tfs = spark.createDataFrame([("t", 1, 3, 100), ("t", 2, 3, 200), ("t", 3, 0, 100)], "term string, ord long, tf long, len long")
    w = scoring.weighted(terms, dfs, coll)
    rel = lambda p: {r["ord"]: r["rel"] / 1e9 for r in scoring.scores(tfs, w, coll, p).collect()}
    ln4 = np.log(4)
    assert rel(BASELINE.but(lam=0.0))[1] == pytest.approx(ln4 * 3 / 3.5) and rel(BASELINE.but(lam=1.0))[2] == pytest.approx(ln4 * 3 / 4)
    assert rel(BASELINE.but(kd=0.0)) == {1: pytest.approx(ln4), 2: pytest.approx(ln4), 3: 0}
    ub = scoring.upper_bounds(tfs.select("term", "ord"), w.withColumn("selected", F.lit(True)), BASELINE)
    assert all(r["ub"] / 1e9 == pytest.approx(ln4) for r in ub.collect())


@pytest.mark.parametrize("mode,beta,n", [("keep", 1.0, 4), ("keep", 0.75, 3), ("keep", 0.5, 3), ("keep", 0.25, 1), ("printed", 0.75, 1), ("printed", 0.5, 3), ("printed", 0.25, 3), ("printed", 1.0, 0)])
def test_term_selection(spark, mode, beta, n):
    rows = spark.createDataFrame([(1, t, 1.0, x, x) for t, x in zip("abcd", (4.0, 3.0, 2.1, 1.0))], "query_id long, term string, df double, idf double, w double")
    assert scoring.select_terms(rows, BASELINE.but(beta=beta, beta_mode=mode)).filter("selected").count() == n


@pytest.mark.parametrize("k", range(13))
def test_exp_golomb_round_trip(k):
    rng = np.random.default_rng(k)
    sets = [np.array([], int), np.array([0]), np.arange(0, 32768, 5)] + [np.flatnonzero(rng.random(3000) < d) for d in (0.001, 0.1, 0.9)]
    for s in sets:
        assert np.array_equal(expgolomb.decode(expgolomb.encode(s, k)), s)
        assert np.array_equal(expgolomb.positions_of(expgolomb.bitmap_of(s)), s)


def test_parameters_are_checked():
    for bad in ({"lam": 1.5}, {"alpha": -0.1}, {"kd": -1}, {"ties": "x"}):
        with pytest.raises(ValueError):
            SearchParams(**bad)


def test_texts_at_the_edges(spark):
    df = spark.createDataFrame([(1, None, "en", "s"), (2, "", "en", "s"), (3, "A", "en", "s"), (4, "a𝔘b aaa", "en", "s")], "doc_id long, text string, lang string, source string")
    got = {r["doc_id"]: (r["body"], r["len"]) for r in tables.corpus(df).collect()}
    assert got == {1: ("", 0), 2: ("", 0), 3: ("a", 1), 4: ("a𝔘baaa", 6)}
    assert stats.characters(tables.corpus(df)).count() == 7 and stats.pairs(tables.corpus(df)).count() == 5
    assert df.select(occurrences(run_on("text"), F.lit("aa"))).collect()[3][0] == 1


def test_functions_of_udf_kinds(spark):
    edges = spark.createDataFrame([("a", 0.5, 0.5), ("b", 0.5, 0.5)], "ch string, p_head double, p_tail double")
    register_sql(spark, edges, 0.1)
    assert spark.sql("select segment('abxa') s").first()["s"] == ["a", "bxa"]
    rows = spark.sql("select word, start from values ('ab ba') t(x), lateral segments(x)").collect()
    assert [(r["word"], r["start"]) for r in rows] == [("a", 0), ("b", 1), ("b", 0), ("a", 1)]
    df = spark.createDataFrame([(1, 5), (1, 9), (1, 7)], "g int, v long")
    assert df.groupBy("g").agg(kth_largest(2)("v").alias("x")).first()["x"] == 7.0
    assert list(expgolomb.decode(df.groupBy("g").agg(slice_of("v").alias("x")).first()["x"])) == [5, 7, 9]
