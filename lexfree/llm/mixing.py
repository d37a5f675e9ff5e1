"""Mixing sources to target weights by Poisson replication; DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, join_groups, unit_hash

#: Larger means are drawn as sums of draws of means up to this one.
MOST_MEAN = 16.0
#: No draw of mean up to 2, or up to MOST_MEAN, reaches these counts with 52 bits of hash.
FEW, MANY = 24, 80


def poisson_count(rate: Column, u: Column) -> Column:
    """The Poisson quantile of u in [0, 1) for this mean, MOST_MEAN at most: how many partial sums of the probabilities are at most u."""
    start = F.struct(F.lit(0).alias("k"), F.exp(-rate).alias("p"), F.exp(-rate).alias("s"), F.lit(False).alias("over"))

    def step(acc: Column, i: Column) -> Column:
        # i-th step: if u has not been reached, move on to the next count
        go = ~acc["over"] & (acc["s"] <= u)
        p = acc["p"] * rate / i
        return F.struct(
            F.when(go, acc["k"] + 1).otherwise(acc["k"]).alias("k"), F.when(go, p).otherwise(acc["p"]).alias("p"),
            F.when(go, acc["s"] + p).otherwise(acc["s"]).alias("s"), (~go).alias("over"),
        )

    # a few steps serve most rows; the longer sequence is only walked for larger means
    far = lambda n: F.aggregate(F.sequence(F.lit(1), F.lit(n)), start, step, lambda a: a["k"])
    return F.when(u < F.exp(-rate), F.lit(0)).when(rate <= 2.0, far(FEW)).otherwise(far(MANY)).cast("int")


def drawn_count(rate: Column, doc_id: Column, seed: int) -> Column:
    """A document's Poisson draw from hashes of its id: by inversion for means up to MOST_MEAN, as a sum of such draws beyond it."""
    parts = F.ceil(rate / MOST_MEAN).cast("int")
    many = F.aggregate(F.sequence(F.lit(1), parts), F.lit(0), lambda n, j: n + poisson_count(rate / parts, unit_hash(doc_id, F.lit(seed), j)))
    return F.when(rate <= MOST_MEAN, poisson_count(rate, unit_hash(doc_id, F.lit(seed)))).otherwise(many)


def source_rates(docs: DataFrame, weights: dict[str, float] | None = None, temperature: float = 0.5, total: float | None = None) -> DataFrame:
    """Target repetition rate of each source: its share of the target size over its size (UTF-8 bytes plus 1 a document).

    weights: target shares by source, scaled to sum to 1 over the sources present; sources not named get none. Without weights, shares
    are sizes to the power of the temperature. total: target size, the corpus's by default."""
    size = F.sum(F.octet_length(F.coalesce("text", F.lit(""))) + 1).cast("double")
    sizes = docs.groupBy("source").agg(size.alias("size"), F.count(F.lit(1)).alias("n_docs"))
    if weights is None:
        sizes = sizes.withColumn("want", F.pow("size", F.lit(temperature)))
    else:
        given = F.create_map(*[x for k, v in weights.items() for x in (F.lit(k), F.lit(float(v)))])
        sizes = sizes.withColumn("want", F.coalesce(given[F.col("source")], F.lit(0.0)))
    sums = sizes.agg(F.sum("want").alias("_wants"), F.sum("size").alias("_all"))
    rate = F.col("want") / F.col("_wants") * (F.col("_all") if total is None else F.lit(float(total))) / F.col("size")
    rates = sizes.crossJoin(F.broadcast(sums)).withColumn("rate", F.round(rate, 12))  # the sums are one row
    return rates.select("source", "size", "n_docs", "want", F.coalesce("rate", F.lit(0.0)).alias("rate"))


def replicate(docs: DataFrame, weights: dict[str, float] | None = None, temperature: float = 0.5, total: float | None = None, seed: int = 3, partitions: int | None = None) -> DataFrame:
    """docs with each row as often as its Poisson draw says, in a global pseudorandom order.

    Adds rate, n_copies, copy_no (from 0) and shuffle_key (uniform in [0, 1)); a document's draw depends on its id and the seed, so it
    is the same on each run. Repeated rows draw alike. A null source is a source of its own; a null id draws as an empty one; a null
    or empty text counts as one byte. An empty table gives no rows. Other columns stay; any with the added names are replaced.
    The order is made by dealing rows to ranges of the uniform key and sorting each, so no pass to sample keys is needed."""
    names = [c for c in docs.columns if c not in ("rate", "n_copies", "copy_no", "shuffle_key")]
    docs = docs.select(*names).withColumn("_src", F.coalesce(F.concat(F.lit("s"), F.col("source")), F.lit("n")))
    rates = source_rates(docs, weights, temperature, total)
    rates = rates.select(F.coalesce(F.concat(F.lit("s"), F.col("source")), F.lit("n")).alias("_key"), "rate", "n_docs")
    rates = Scratch(docs.sparkSession, "mixing").save(rates, "rates")
    rows = join_groups(docs.withColumnRenamed("_src", "_key"), rates, "_key", "n_docs", F.col("doc_id")).drop("_key")
    rows = rows.withColumn("n_copies", drawn_count(F.col("rate"), F.col("doc_id"), seed)).filter("n_copies > 0")
    rows = rows.withColumn("copy_no", F.explode(F.sequence(F.lit(0), F.col("n_copies") - 1)))
    rows = rows.withColumn("shuffle_key", unit_hash(F.col("doc_id"), F.col("copy_no"), F.lit(seed + 1)))
    parts = partitions or int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return rows.repartitionById(parts, F.floor(F.col("shuffle_key") * parts).cast("int")).sortWithinPartitions("shuffle_key", "doc_id", "copy_no")
