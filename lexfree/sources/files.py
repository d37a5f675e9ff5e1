"""Documents in other file formats than parquet: written and read so that every text comes back as it was."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.lineage import shared_root
from .tables import read

#: What a format needs for texts with line ends, quotes and backslashes.
OPTIONS: dict[str, dict[str, str]] = {
    "csv": {"header": "true", "multiLine": "true", "quote": '"', "escape": '"', "quoteAll": "true", "nullValue": "\x00", "emptyValue": "", "ignoreLeadingWhiteSpace": "false", "ignoreTrailingWhiteSpace": "false", "lineSep": "\n"},
    "json": {}, "orc": {}, "parquet": {},
}


def write_as(df: DataFrame, kind: str, path: str) -> None:
    """A table as csv, json, orc, parquet, or text: one JSON object a line."""
    if kind == "text":
        df.select(F.to_json(F.struct(*df.columns), {"ignoreNullFields": "false"}).alias("value")).write.text(path)
    else:
        df.write.format(kind).options(**OPTIONS[kind]).save(path)


def read_as(spark: SparkSession, kind: str, path: str, schema) -> DataFrame:
    if kind == "text":
        return spark.read.text(path).select(F.from_json("value", schema).alias("r")).select("r.*")
    return spark.read.schema(schema).format(kind).options(**OPTIONS[kind]).load(path)


def whole_texts(spark: SparkSession, path: str) -> DataFrame:
    """A row for each file under a path: doc_id (a hash of its name), text, lang and source (the file)."""
    name = F.col("_metadata.file_path")
    rows = spark.read.option("recursiveFileLookup", "true").text(path, wholetext=True).select(F.xxhash64(name).alias("doc_id"), F.col("value").alias("text"), F.lit("").alias("lang"), name.alias("source"))
    return rows


def round_trip(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """doc_id, lang, n_chars and the text's digest of the documents, after a way through a file format."""
    docs = read(spark, sf_dir, "documents").select("doc_id", "text", "lang", "n_chars")
    path = f"{shared_root(spark)}/{kind}-{uuid.uuid4().hex[:12]}"
    write_as(docs, kind, path)
    return read_as(spark, kind, path, docs.schema).select("doc_id", "lang", "n_chars", F.md5(F.col("text").cast("binary")).alias("digest"))
