"""What workers keep between tasks."""

from __future__ import annotations

import corpus_pipeline
from lexfree.llm import packing
from lexfree.llm.queries import default_tokenizer


def test_idle_workers_keep_few_words(monkeypatch):
    monkeypatch.setattr(packing, "KEPT_WORDS", 3)
    coder = packing.WordTokenizer(default_tokenizer())
    few, many = ["one two"], ["one two three four five"]
    ids = coder.encode(few)
    coder.rest()
    assert len(coder.known) == 2
    more = coder.encode(many)
    coder.rest()
    assert not coder.known
    assert coder.encode(few) == ids and coder.encode(many) == more


def test_pipeline_sends_small_batches(spark):
    docs = spark.createDataFrame([(i, f"text number {i}", "en", "web", 10) for i in range(3)], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    corpus_pipeline.without_secrets(spark, docs, "")
    assert int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) == corpus_pipeline.ARROW_ROWS
