"""Batches over the limits of `operators/blocks.py` are ranked row by row, and alike."""

import pytest
from conftest import SMALL

from lexfree.operators import blocks
from lexfree.plans.params import BASELINE
from lexfree.plans.workbench import Workbench


@pytest.fixture(scope="module")
def bench(spark):
    return Workbench(spark, SMALL)


def answer(bench, p):
    return sorted(map(tuple, bench.answer(p).select("query_id", "doc_id", "score", "rank").collect()))


@pytest.mark.parametrize("limit", ["MOST_TERMS", "MOST_PAIRS", "MOST_COUNTS"])
def test_length_component_in_large_batches(spark, bench, monkeypatch, limit):
    p = BASELINE.but(len_corr=0.1)
    small = answer(bench, p)
    monkeypatch.setattr(blocks, limit, 0)
    large = Workbench(spark, SMALL)
    assert large.places(p) is None
    assert answer(large, p) == small


@pytest.mark.parametrize("limit", ["MOST_TERMS", "MOST_PAIRS", "MOST_COUNTS"])
def test_words_counted_in_large_batches(spark, bench, monkeypatch, limit):
    p = BASELINE.but(tf_mode="token")
    small = answer(bench, p)
    monkeypatch.setattr(blocks, limit, 0)
    large = Workbench(spark, SMALL)
    assert large.places(p) is None
    assert answer(large, p) == small != answer(large, BASELINE)
