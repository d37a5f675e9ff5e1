"""A corpus made ready for training in five stages, each on all that the stage before it kept.

quality classifier -> near-duplicate removal -> secret redaction -> mixing to target weights -> packing. Stages but the last return the
columns of documents; the last returns pieces of sequences.

Rows that are odd: a null or empty text is judged, kept or dropped like any text of its content, has no near duplicates and no secrets, and
packs as its closing id alone. Null ids are ids like others, last in the order of a group's rows. A repeated row goes with the near
duplicates unless it has no words. Very long texts are handled whole. An empty table gives no rows. Columns besides those of documents,
clashing names among them, are left out by the first stage."""

from __future__ import annotations

from functools import wraps

from pyspark.sql import DataFrame, SparkSession

from lexfree.llm import dedup, mixing, packing, quality, secrets
from lexfree.llm.common import Scratch, collected, table
from lexfree.llm.queries import default_tokenizer

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: Per cent of similarity, on shingles of five words, from which the near-dedup stage links documents; op5_near_dedup has its own 85.
LINK_AT = 80

#: Rows of an Arrow batch between an executor and its Python workers: either side holds a batch or two for each task, outside of the heap.
ARROW_ROWS = 1000

_PAST: list[Scratch] = []  # of the last stage that was called


def stage(f):
    """A stage's rows are written before the next is called, which may therefore drop what the one before it had written meanwhile."""

    @wraps(f)
    def run_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        while _PAST:
            _PAST.pop().close()
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", ARROW_ROWS)
        with collected(_PAST):
            return f(spark, docs, sf_dir)

    return run_stage


@stage
def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier, learned from the labels, does not reject."""
    return quality.keep_good(docs.select(*COLUMNS), table(spark, sf_dir, "labels"))


@stage
def without_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates (LINK_AT), that with the smallest id."""
    return dedup.without_near_duplicates(docs.select(*COLUMNS), LINK_AT)


@stage
def without_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with secrets in their texts replaced; n_chars follows."""
    return secrets.redact(docs.select(*COLUMNS))


@stage
def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the sources' target weights ask for, in a global shuffle."""
    return mixing.replicate(docs.select(*COLUMNS)).select(*COLUMNS)


@stage
def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of at most 2048 ids."""
    return packing.pack(docs, default_tokenizer())


STAGES = [("quality", good_quality), ("near_dedup", without_near_duplicates), ("secrets", without_secrets), ("mixing", mixed), ("packing", packed)]

#: The classifier, the sketches and the tokenizer are beyond SQL; tests/llm hold the rows of every stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages over documents, each stage's rows written and read again; a stage's input goes once its rows are written."""
    kept, before = Scratch(spark, "pipeline"), None
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, f in STAGES[:-1]:
        docs = kept.save(f(spark, docs, sf_dir), name)
        if before:
            kept.drop(before)
        before = name
    return STAGES[-1][1](spark, docs, sf_dir)
