"""Registered queries against their SQL in a second engine, on the smallest tables (a part of them; the driver runs all)."""

import math

import pytest
from conftest import SMALL

import __spark_entry__ as entry

NAMES = "corpus_runon edge_stats class_transitions break_probs segment_terms query_terms code_hash code_balanced term_bits probe_slices df_signature df_estimate_factored_count scores_blended upper_bounds stop_step search_topk search_relaxed search_combined boolean_and inverted_rank bigram_rank cosine_rank recall_precision overlap_at_k join_orders_lineitem asof_events cube_docs win_lag vocab_except fn_string fn_array".split()
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck():
    import duckdb

    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SMALL}/{t}.parquet'")
    return con


def plain(v):
    if v is None or isinstance(v, float) and math.isnan(v):
        return "null"
    return f"{float(v):.5f}" if isinstance(v, (int, float)) and not isinstance(v, bool) or type(v).__name__ == "Decimal" else str(v)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, duck, name):
    df = entry.queries()[name](spark, SMALL)
    cols = sorted(df.columns)
    got = sorted(tuple(plain(r[c]) for c in cols) for r in df.collect())
    cur = duck.execute(entry.oracle_sql()[name])
    names = [d[0] for d in cur.description]
    want = sorted(tuple(plain(r[names.index(c)]) for c in cols) for r in cur.fetchall())
    assert sorted(names) == cols and got == want


def test_entry_and_registration(spark):
    assert entry.entry(spark).columns == ["query_id", "doc_id", "score", "rank"]
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_entry_module_needs_no_session():
    import subprocess
    import sys
    from pathlib import Path

    code = "import __spark_entry__ as e; assert len(e.queries()) > 100 and e.oracle_sql()"
    subprocess.run([sys.executable, "-c", code], cwd=Path(entry.__file__).parent, check=True)


def test_embedding_topk_asks_with_every_twentieth_vector(spark, duck):
    import numpy as np

    test_query_equals_sql(spark, duck, "embedding_topk")
    rows = spark.read.parquet(f"{SMALL}/embeddings.parquet").filter("vec_id > 0")  # no vector 0 is needed
    ids = {r["vec_id"]: np.asarray(r["embedding"], float) for r in rows.collect()}
    from lexfree.operators import relational

    got = {}
    for r in relational.cosine_topk(rows).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"]))
    assert set(got) == {i for i in ids if i % 20 == 0}
    for q, found in got.items():
        order = sorted((-round(float(v @ ids[q] / np.sqrt((v @ v) * (ids[q] @ ids[q]))), 6), i) for i, v in ids.items())[:20]
        assert [v for _, v in sorted(found)] == [i for _, i in order]
