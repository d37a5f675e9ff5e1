"""The whole grid of parameters, in two parts: segmentation and scoring (threshold, kd, lam), and what saves time (alpha, beta, gamma), each for
every k. `python -m lexfree.plans.grid OUT.jsonl` runs it over $BENCH_SF_DIR and writes a line for each setting; settings that OUT.jsonl
already holds are not run again.

Candidates are evaluated once for the settings that share them: alpha and k only move the stop, and without unselected terms (beta 1) gamma
weighs nothing, so these settings are run with gamma 1 alone."""

from __future__ import annotations

import json
import os
import sys
from collections.abc import Iterator
from functools import reduce
from itertools import product
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import scoring
from .lineage import cut, hinted
from .params import BASELINE, SearchParams
from .search import weigh_terms
from .workbench import Workbench, workbench

THRESHOLDS, NORMALISERS, LENGTH_SHARES = (0.0, 0.05, 0.1, 1.0), (0.0, 0.5, 1.0, 2.0), (0.0, 0.2, 0.25, 0.5, 0.75, 1.0)
RELAXATIONS, SELECTIONS, REST_WEIGHTS, WANTED = (1.0, 0.75, 0.5, 0.25), (1.0, 0.75, 0.5, 0.25), (1.0, 0.5, 0.1, 0.01), (0, 10, 20, 50, 100)

#: Settings that are evaluated, with the relaxations of each.
SCORING = [(BASELINE.but(threshold=t, kd=d, lam=s), (1.0,)) for t, d, s in product(THRESHOLDS, NORMALISERS, LENGTH_SHARES)]
SAVING = [(BASELINE.but(beta=b, gamma=g), RELAXATIONS) for b, g in product(SELECTIONS, REST_WEIGHTS) if b < 1.0 or g == 1.0]


def _terms(b: Workbench, p: SearchParams) -> float:
    """Terms a request finds candidates by."""
    rows = b.terms(p.threshold) if p.beta == 1.0 else weigh_terms(b.index(), b.terms(p.threshold), p)[0].filter("selected")
    return rows.agg(F.count(F.lit(1)) / F.count_distinct("query_id")).first()[0] or 0.0


def measured(b: Workbench, p: SearchParams, alphas: tuple[float, ...] = (1.0,), ks: tuple[int, ...] = WANTED) -> DataFrame:
    """alpha, k, candidates, l_star (means of the requests with candidates), and recall and precision of the answer (means of those judged)."""
    done = b.evaluated(p)
    one = lambda a: scoring.stop_steps(done, p.but(alpha=a), list(ks)).select(F.lit(float(a)).alias("alpha"), "*")
    stops = cut(reduce(DataFrame.unionByName, map(one, alphas)))
    place = F.row_number().over(Window.partitionBy("alpha", "k", "query_id").orderBy(F.desc("rel"), "ord"))
    answer = done.join(hinted(stops), "query_id").filter("pos <= l_star").withColumn("rank", place).filter("rank <= k")
    hits = b.qrels.select("query_id", (F.col("doc_id") + 1).alias("ord"), F.lit(1).alias("hit"))
    found = answer.join(hits, ["query_id", "ord"], "left").groupBy("alpha", "k", "query_id").agg(F.count("hit").alias("found"), F.count(F.lit(1)).alias("shown"))
    wanted = b.qrels.groupBy("query_id").agg(F.count(F.lit(1)).alias("wanted"))
    sizes = done.groupBy("query_id").agg(F.count(F.lit(1)).alias("n"))
    rows = stops.join(sizes, "query_id").join(wanted, "query_id", "left").join(found, ["alpha", "k", "query_id"], "left")
    share = lambda of: F.avg(F.when(F.col("wanted").isNotNull(), F.coalesce(F.col("found") / F.col(of), F.lit(0.0))))
    return rows.groupBy("alpha", "k").agg(F.avg("n").alias("candidates"), F.avg("l_star").alias("l_star"), share("wanted").alias("recall"), share("shown").alias("precision"))


def lines(b: Workbench, settings: list[tuple[SearchParams, tuple[float, ...]]], known: set[tuple], ks: tuple[int, ...] = WANTED) -> Iterator[dict]:
    """A line for each setting, relaxation and k, but for those that are known."""
    for p, alphas in settings:
        own = {"threshold": p.threshold, "kd": p.kd, "lam": p.lam, "beta": p.beta, "gamma": p.gamma}
        if all((*own.values(), a, k) in known for a, k in product(alphas, ks)):
            continue
        terms = _terms(b, p)
        rows = measured(b, p, alphas, ks).orderBy(F.desc("alpha"), "k").collect()  # a row for each relaxation and k
        for r in rows:
            yield {**own, "alpha": r["alpha"], "k": r["k"], **{n: None if v is None else round(v, 6) for n, v in (("terms", terms), *((c, r[c]) for c in ("candidates", "l_star", "recall", "precision")))}}
        b.forget(p)


def main(out: str) -> None:
    cpus = os.environ.get("BENCH_CPUS", "4")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("grid").config("spark.sql.shuffle.partitions", str(max(8, 2 * int(cpus)))).config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "5g"))
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    b = workbench(spark, os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"))
    file = Path(out)
    rows = [json.loads(x) for x in file.read_text().splitlines()] if file.exists() else []
    known = {tuple(r[c] for c in ("threshold", "kd", "lam", "beta", "gamma", "alpha", "k")) for r in rows}
    with file.open("a") as f:
        for row in lines(b, SCORING + SAVING, known):
            f.write(json.dumps(row) + "\n")
            f.flush()
    spark.stop()


if __name__ == "__main__":
    main(sys.argv[1])
