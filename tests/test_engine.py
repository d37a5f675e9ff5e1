"""The engine on the smallest tables: invariants, strategies, persistence, plans and streams."""

import re

import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from lexfree.operators import scoring, signature, stats
from lexfree.plans.params import BASELINE, COMBINED, RELAXED
from lexfree.plans.search import Index, search
from lexfree.plans.workbench import workbench
from lexfree.sources import tables
from lexfree.streaming.queries import Registration, class_totals, stream_of


@pytest.fixture(scope="module")
def bench(spark):
    return workbench(spark, SMALL)


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_no_false_dismissals_and_df_order(bench):
    tfs = bench.tfs()
    held = bench.corpus.select("ord", "body").join(F.broadcast(bench.terms().select("term").distinct()), F.contains("body", "term")).select("term", "ord")
    assert held.join(tfs.select("term", "ord"), ["term", "ord"], "left_anti").isEmpty()
    assert tfs.filter("tf > 0").count() == held.count()


def test_scores_stay_under_their_bounds(bench):
    for p in (BASELINE, BASELINE.but(kd=2.0, lam=1.0), BASELINE.but(kd=0.0)):
        assert bench.evaluated(p).filter("rel > ub").isEmpty()


def test_strategies_agree_with_brute_force(bench):
    want = rows(bench.search(BASELINE.but(strategy="exhaustive")).ranking)
    assert rows(bench.search(BASELINE).ranking) == want and rows(bench.search(BASELINE.but(strategy="rounds")).ranking) == want


def test_relaxing_opens_no_more_documents(bench):
    a, b = ({r["query_id"]: r["l_star"] for r in bench.stops(p).collect()} for p in (BASELINE, RELAXED))
    assert all(b[q] <= a[q] for q in a)


def test_trends_of_the_experiments(bench):
    mean = lambda p: bench.stops(p).agg(F.avg("l_star")).first()[0]
    kd = [mean(BASELINE.but(kd=x, lam=0.0)) for x in (0.0, 0.5, 1.0, 2.0)]
    assert kd == sorted(kd)
    alpha = [mean(BASELINE.but(alpha=x)) for x in (1.0, 0.75, 0.5, 0.25)]
    assert alpha == sorted(alpha, reverse=True) and alpha[2] < alpha[0] / 2
    assert mean(COMBINED) < mean(BASELINE)


def test_probes_agree(bench):
    wanted = signature.term_bits(bench.terms(), bench.index().code)
    assert rows(signature.probe_rows(bench.bits(), wanted)) == rows(bench.hits().select("term", "ord"))


def test_index_survives_saving(spark, bench, tmp_path):
    index = bench.index()
    index.save(f"file://{tmp_path}/ix", files=2)
    again = Index.load(spark, f"file://{tmp_path}/ix")
    assert rows(search(bench.requests, again, BASELINE).ranking) == rows(bench.search(BASELINE).ranking)
    plan = signature.probe_bitmaps(again.slices, signature.term_bits(bench.terms(), again.code))._jdf.queryExecution().toString()
    assert re.search(r"PushedFilters: \[[^\n]*In\(bit", plan) and "SortMergeJoin" not in plan.split("== Physical Plan ==")[1]
    assert set(again.slices.columns) == {"bucket", "bit", "n", "kind", "payload"} and again.slices.filter("kind = 'eg'").count() > 0  # slices are stored coded


def test_registration_stream_equals_a_rebuild(spark, bench, tmp_path):
    r = Registration(f"file://{tmp_path}/reg")
    r.start(stream_of(spark, SMALL, "documents")).awaitTermination()
    assert rows(r.slices(spark).select("bit", "n")) == rows(bench.index().slices.select("bit", "n"))
    assert rows(r.edges(spark).select("ch", "n", "n_head", "n_tail")) == rows(stats.edge_counts(tables.spaced_words(bench.docs)).select("ch", "n", "n_head", "n_tail"))


def test_stateful_stream_counts_classes(spark, bench, tmp_path):
    q = class_totals(stream_of(spark, SMALL, "documents")).writeStream.format("memory").queryName("totals").outputMode("update").option("checkpointLocation", f"file://{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    want = {r["m"]: r["n"] for r in bench.index().chars.groupBy("m").agg(F.sum("n").alias("n")).collect()}
    assert {r["m"]: r["n"] for r in spark.table("totals").collect()} == want


def test_no_window_ranks_all_candidates(bench):
    """Places come from counts of bounds; rows are only sorted inside one bound, or cut off at the places wanted."""
    bounds = scoring.upper_bounds(bench.hits(), bench.weights().withColumn("selected", F.lit(True)), BASELINE)
    counts = scoring.bound_counts(bounds)
    assert counts.count() < bounds.count()
    wanted = counts.select("query_id").distinct().selectExpr("query_id", "3L AS low", "9L AS high")
    got = rows(scoring.heads(bounds, counts, wanted))
    assert got == rows(scoring.prerank(bounds).filter("pos > 3 AND pos <= 9").select("query_id", "ord", "ub", "pos"))
    plan = scoring.heads(bounds, counts, wanted)._jdf.queryExecution().executedPlan().toString()
    assert "WindowGroupLimit" in plan


def test_signals_lift_documents_within_their_bound(spark, bench):
    from lexfree.plans.search import Signal

    best = {r["query_id"]: r["doc_id"] for r in bench.search(BASELINE.but(k=1)).ranking.collect()}
    lifted = spark.createDataFrame([(8, 900_000_000_000)], "ord bigint, signal bigint")
    got = {(r["query_id"], r["rank"]): r["doc_id"] for r in bench.search(BASELINE, Signal(lifted, 900_000_000_000)).ranking.collect()}
    held = {r["query_id"] for r in bench.evaluated().filter("ord = 8").collect()}
    assert held and all(got[q, 1] == (7 if q in held else best[q]) for q in best)


def test_parameters_that_cannot_be_carried_out(bench):
    for bad in ({"growth": 1}, {"tf_mode": "words"}, {"alpha": 1.5}):
        with pytest.raises(ValueError):
            BASELINE.but(**bad)
    with pytest.raises(ValueError, match="spaced"):
        search(bench.requests, bench.index(), BASELINE.but(tf_mode="token")).ranking.collect()


def test_sparse_and_repeated_ids_are_numbered(spark):
    docs = spark.createDataFrame([(10**12, "b", "en", "s"), (None, "a", "en", "s"), (7, "c", "en", "s"), (7, "d", "en", "s"), (7, "d", "en", "s")], "doc_id bigint, text string, lang string, source string")
    got = tables.numbered(docs).collect()
    assert sorted(r["doc_id"] for r in got) == list(range(5)) and sorted(r["text"] for r in got) == list("abcdd")
    assert {r["given_id"] for r in got} == {10**12, None, 7}
    names = docs.selectExpr("concat('k', doc_id) AS doc_id", "text", "lang", "source")
    index = Index.build(tables.numbered(names))
    assert index.corpus.count() == 5


def test_particles_are_no_words(spark):
    from lexfree.operators import querygen

    asked = spark.createDataFrame([(1, "半導体からの生産です"), (2, "はがき")], "query_id bigint, request string")
    got = {r["query_id"]: [] for r in asked.collect()}
    for r in querygen.compounds(asked).orderBy("pos").collect():
        got[r["query_id"]].append(r["compound"])
    assert got == {1: ["半導体", "生産"], 2: ["はがき"]}


def test_odd_requests(spark, bench):
    asked = spark.createDataFrame([(1, ""), (2, "x"), (3, "the of"), (4, "zzqqzz"), (5, None)], "query_id long, request string")
    got = {r["query_id"] for r in search(asked, bench.index(), BASELINE).ranking.collect()}
    assert got <= {2, 4}


def test_length_correction_keeps_the_bound(bench):
    out = scoring.length_corrected(bench.evaluated(), bench.weights(), bench.corpus, bench.index().coll, 0.2)
    assert out.filter("rel > ub").isEmpty()


def test_grams_equal_brute_force(spark):
    from lexfree.functions.chars import gram_array

    texts = ["", "a", "ab", "abc", "平和維持", "a😀b😀", "é" * 5, "xy" * 3000, None]
    rows = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "id int, t string")
    for n in (1, 2, 3):
        got = {r.id: r.g for r in rows.select("id", gram_array("t", n).alias("g")).collect()}
        assert got == {i: [t[k : k + n] for k in range(len(t) - n + 1)] if t else [] for i, t in enumerate(texts)}


def test_streams_of_folders_are_whole(spark, tmp_path):
    from lexfree.streaming.queries import STREAMING, drained

    for name, key in (("documents", "doc_id"), ("events", "ts")):
        rows = spark.read.parquet(f"{SMALL}/{name}.parquet")
        rows.orderBy(F.desc(key)).coalesce(1).write.option("maxRecordsPerFile", -(-rows.count() // 3)).parquet(f"{tmp_path}/{name}.parquet")
        assert len(list((tmp_path / f"{name}.parquet").glob("part-*"))) > 1
    docs = drained(stream_of(spark, str(tmp_path), "documents").select("doc_id"), "append")
    assert sorted(docs.collect()) == sorted(spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id").collect())
    for name in ("stream_tumbling", "stream_sessions"):
        f = STREAMING[name][0]
        got = sorted(f(spark, str(tmp_path)).collect())
        assert got and got == sorted(f(spark, SMALL).collect())


def test_grid_measures_what_the_queries_do(bench):
    """Two settings of the grid against the stop test and ranking of single queries, at several k; settings at hand are not run again."""
    from lexfree.plans import grid

    ks, p = (0, 10, 20), BASELINE.but(beta=0.5, gamma=0.1)
    got = list(grid.lines(bench, [(p, (1.0, 0.5))], set(), ks))
    assert len(got) == 6
    relevant = {(r["query_id"], r["doc_id"]) for r in bench.qrels.collect()}
    judged = {q for q, _ in relevant}
    for row in got:
        one = p.but(alpha=row["alpha"], k=row["k"])
        stops = {r["query_id"]: r["l_star"] for r in bench.stops(one).collect()}
        assert row["l_star"] == pytest.approx(sum(stops.values()) / len(stops), abs=1e-6)
        shown = {(r["query_id"], r["doc_id"]) for r in bench.answer(one).collect()}
        want = [sum((q, d) in shown for a, d in relevant if a == q) / sum(a == q for a, _ in relevant) for q in judged & stops.keys()]
        assert row["recall"] == pytest.approx(sum(want) / len(want), abs=1e-6)
    known = {(r["threshold"], r["kd"], r["lam"], r["beta"], r["gamma"], r["alpha"], r["k"]) for r in got}
    assert not list(grid.lines(bench, [(p, (1.0, 0.5))], known, ks))
    bench.forget(p)
    assert len({(q.threshold, q.kd, q.lam) for q, _ in grid.SCORING}) == 96 and len(grid.SAVING) == 13
