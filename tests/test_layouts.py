"""Other layouts and many settings over one collection: what is known already is not made again, and results stay."""

import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from lexfree.operators import signature
from lexfree.plans.params import BASELINE
from lexfree.plans.registry import _QUERIES, TRIGRAMS, WIDE
from lexfree.plans.search import Index
from lexfree.plans.workbench import Workbench


@pytest.fixture(scope="module")
def bench(spark):
    return Workbench(spark, SMALL)


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("name,layout", [("false_drops_trigrams", TRIGRAMS), ("false_drops_wide", WIDE)])
def test_layouts_take_no_census_and_read_no_bodies_again(bench, monkeypatch, name, layout):
    """true hits come from the one term file; only the slices are made."""
    _, code, slices = Index._signed(bench.corpus, layout)
    found = signature.probe(slices, signature.term_bits(bench.terms(), code, layout))
    bodies = bench.corpus.select("ord", "body")
    want = found.join(bodies, "ord").agg(F.count(F.lit(1)), F.count_if(F.contains("body", "term"))).first()
    monkeypatch.setattr(signature, "census", lambda *a: pytest.fail("a census"))
    got = _QUERIES[name](bench).first()
    assert (got["hits"], got["true_hits"]) == tuple(want)
    assert {k[2] for k in bench._kept if k[0] == "file"} <= {bench.index().layout}
    assert rows(bench.index(layout).code) == rows(code)
    assert rows(bench.index(layout).slices.select("bucket", "bit", "n", "payload")) == rows(slices.select("bucket", "bit", "n", "payload"))


def test_signatures_by_table(monkeypatch):
    bodies = ["", "a", "abab", "b" * 70, "ba", "\U0001f600a"]
    features = {f for x in bodies for n in (1, 2, 3) for i in range(len(x) - n + 1) if len(f := x[i : i + n]) == n}
    code = {f: 7 * i % 2048 for i, f in enumerate(sorted(features))}
    monkeypatch.setattr(signature, "PIECE", 4)
    for x, sig in zip(bodies, signature._signatures(code, TRIGRAMS)(bodies), strict=True):
        own = {code[x[i : i + n]] for n in (1, 2, 3) for i in range(len(x) - n + 1)}
        assert {8 * k + j for k, c in enumerate(sig) for j in range(8) if c >> j & 1} == own


def test_candidates_of_many_settings(bench):
    """one pass over the term file gives what a pass for each setting does."""
    settings = [BASELINE.but(beta=v) for v in (1.0, 0.75, 0.5, 0.25)] + [BASELINE.but(beta=0.5, beta_mode="discard")]
    for p, got in zip(settings, bench.candidates_of(settings), strict=True):
        assert rows(got) == rows(bench.candidates(p).select("query_id", "candidates")) != []
