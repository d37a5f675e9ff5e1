"""Times headline queries over $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Settings: the paper's threshold on pairs, and the threshold that suits this alphabet with trigram bits beside them. In each, the four curves
(neither optimisation, relaxed stop, term selection, both) at k = 20, and in the calibrated setting the plain search at every k."""

from __future__ import annotations

import json
import os
import re
import time

from pyspark.sql import SparkSession

from lexfree.plans.params import BASELINE, COMBINED, DEFAULT_LAYOUT, RELAXED, SELECTED, SignatureLayout
from lexfree.plans.search import search
from lexfree.plans.workbench import workbench

CURVES = (("search_combined", COMBINED), ("search_selected", SELECTED), ("search_relaxed", RELAXED), ("search_topk", BASELINE))
KS = (0, 10, 20, 50, 100)


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "4")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", str(max(8, 2 * int(cpus)))).config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "5g"))
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}
    counters: dict[str, dict] = {}
    skipped: list[str] = []  # not begun when the time was up
    limit = float(os.environ.get("BENCH_SECONDS", "150"))

    def timed(name: str, run):
        start = time.time()
        out = run()
        took[name] = round(time.time() - start, 3)
        return out

    b = workbench(spark, sf_dir)
    timed("index_build", b.index)
    n = timed("query_terms", lambda: b.terms().select("query_id").distinct().count())

    def run(name: str, p, layout) -> None:
        if sum(took.values()) > limit:
            skipped.append(name)
            return
        terms, index = b.terms(p.threshold), b.index(layout)
        result = timed(name, lambda: (r := search(b.requests, index, p, terms=terms), r.ranking.count())[0])
        row = result.counters.selectExpr("avg(n_terms) terms", "avg(n_candidates) candidates", "avg(l_star) l_star", "avg(n_opened) opened").first()
        counters[name] = {k: None if v is None else round(v, 2) for k, v in row.asDict().items()}

    for name, p in CURVES:
        run(name, p, DEFAULT_LAYOUT)
    own, layout = b.calibrated(), SignatureLayout(trigram_bits=3072)
    timed("index_build_trigrams", lambda: b.index(layout))
    for name, p in CURVES:
        run(f"{name}_calibrated", p.but(threshold=own), layout)
    for k in KS:
        if k != BASELINE.k:
            run(f"search_topk_calibrated_k{k}", BASELINE.but(threshold=own, k=k), layout)
    times = {}
    for end in ("", "_calibrated"):
        if f"search_topk{end}" in took:
            times |= {name + end: round(took[f"search_topk{end}"] / took[name + end], 2) for name, _ in CURVES[:-1] if name + end in took}
    m = re.search(r"sf([\d.]+)", sf_dir)
    print(json.dumps({"metric": "all benchmark requests: indexes, and searches in two settings", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": float(m[1]) if m else None, "requests": n, "threshold_calibrated": round(own, 6), "speed_up": times, "counters": counters, "skipped": skipped}))
    spark.stop()


if __name__ == "__main__":
    main()
