"""The training-data operators against brute force, on small fixtures with the odd cases, and on the smallest tables."""

from __future__ import annotations

import collections
import hashlib
import re
import zlib

import numpy as np
import pytest

from lexfree.llm import common, dedup, media, mixing, packing, quality, secrets, sharding, topk, toxicity, warc
from lexfree.llm.queries import default_tokenizer

SMALL = "/root/testdata/sf0.001"
DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint, score double, size bigint"
LONG = " ".join(f"w{i % 977} x{i}" for i in range(30_000))
ODD = [(1, None, "en", "a", 0, 1.0, 5), (2, "", None, None, 0, None, None), (3, " \n\t", "en", "a", 3, 0.0, 1), (4, "one", "en", "a", 3, 0.0, 1), (5, LONG, "en", "b", 1, 0.0, 1), (6, "Ünï 半導体 👍 token=abcdef1", "de", "b", 1, 0.0, 1), (7, "one", "en", "a", 3, 0.0, 1), (7, "one", "en", "a", 3, 0.0, 1), (None, "no id here", "en", "a", 3, 0.0, 1)]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, DOCS)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SMALL}/documents.parquet")


def texts(df):
    return {r["doc_id"]: r["text"] for r in df.collect()}


# ---- archives ----


@pytest.mark.parametrize("zip64", [False, True])
def test_archives_round_trip(spark, zip64):
    same, short = "<p>" + "x" * 120 + "</p>", "<p>s</p>"
    rows = [(5, "u", same), (3, None, same), (9, "http://é/\r\nx", same), (1, "u", short), (2, "u", short), (4, "u", None), (6, "u", ""), (None, "u", "z" * 200), (7, "u", "é" * 60_000)]
    got = {r["page_id"]: r for r in warc.archive_round_trip(spark.createDataFrame(rows, "page_id bigint, url string, html string"), 4096, zip64).collect()}
    assert len(got) == len(rows)
    for page, _, html in rows:
        raw = (html or "").encode()
        assert got[page]["payload_bytes"] == len(raw) and got[page]["payload_digest"] == hashlib.sha256(raw).hexdigest()
        again = html == same and page != 3
        assert (got[page]["record_type"], got[page]["refers_to"]) == (("revisit", 3) if again else ("response", None))
        assert got[page]["payload"] == (None if again else raw)
    assert warc.archive_round_trip(spark.createDataFrame([], "page_id bigint, url string, html string")).isEmpty()


def test_directory_reads_only_ranges():
    big = [b"".join(hashlib.sha256(b"%d %d" % (i, j)).digest() for j in range(8000)) for i in range(3)]  # does not compress
    data = warc.package({"a.warc.gz": [b"WARC/1.1 a", *big], "b.warc.gz": [b"WARC/1.1 b" * 500]}, zip64=True)
    asked = []
    reader = warc.PackageReader(lambda n, at: asked.append((at, n)) or data[at : at + n], len(data))
    places = reader.index()
    assert len(places) == 5 and reader.stored("archive/a.warc.gz").method == 0 and "archive/b.warc.gz" in reader.members
    assert sum(n for _, n in asked) < 100_000 < len(data) / 5  # the tail, directory, local headers and index alone
    import gzip

    assert [gzip.decompress(data[at : at + n]) for at, n in places] == [b"WARC/1.1 a", *big, b"WARC/1.1 b" * 500]
    with pytest.raises(ValueError):
        warc.PackageReader(lambda n, at: b"no package at all"[at : at + n], 17)


def test_packages_of_others(spark, tmp_path):
    """Several archives and indexes under names of their own, and an index line that names nothing."""
    import gzip
    import zipfile

    def made(page, text):
        raw = text.encode()
        return gzip.compress(warc.record(page, None, raw, hashlib.sha256(raw).hexdigest(), "response", None))

    one, two = made(1, "eins"), made(2, "zwei")
    for name, line in (("good.zip", "0 0 {} z.warc.gz"), ("bad.zip", "0 0 {} gone.warc.gz")):
        with zipfile.ZipFile(tmp_path / name, "w") as z:
            z.writestr("archive/y.warc.gz", one)
            z.writestr("archive/z.warc.gz", two)
            z.writestr("indexes/first.cdx", f"0 0 {len(one)} y.warc.gz\n")
            z.writestr("indexes/second.cdx", line.format(len(two)))
            z.writestr("datapackage.json", "{}")
    read = lambda name: warc.read_packages(spark.createDataFrame([(f"file://{tmp_path}/{name}", 1)], "path string, bytes bigint"))
    assert {r["page_id"]: bytes(r["payload"]) for r in read("good.zip").collect()} == {1: b"eins", 2: b"zwei"}
    with pytest.raises(Exception, match="names no archive"):
        read("bad.zip").collect()


def test_archives_of_tables_with_clashing_columns(spark):
    df = spark.createDataFrame([(1, "u", "<p>" + "y" * 200, "x", 3), (2, "u", "<p>" + "y" * 200, "z", 4)], "page_id bigint, url string, html string, payload_digest string, _n int")
    assert [(r["page_id"], r["record_type"], r["refers_to"]) for r in sorted(warc.archive_round_trip(df).collect())] == [(1, "response", None), (2, "revisit", 1)]


# ---- shards ----


@pytest.mark.parametrize("n", [1, 2, 3, 7, 64, 1000, 4097])
def test_permutation_and_inverse(n):
    f = sharding.Feistel(n, 5)
    place = f.place(np.arange(n))
    assert sorted(place) == list(range(n)) and list(f.row(place)) == list(range(n))


def test_shards(spark, odd, none):
    rows = sharding.assign_shards(odd, 4).collect()
    assert len(rows) == len(ODD) and sorted(r["row_number"] for r in rows) == list(range(len(ODD)))
    by = collections.defaultdict(list)
    for r in rows:
        by[r["shard"]].append(r["slot"])
        s, t = sharding.shard_and_slot([r["row_number"]], len(ODD), 4, 20)
        assert (s[0], t[0]) == (r["shard"], r["slot"])
    assert all(sorted(v) == list(range(len(v))) for v in by.values()) and max(map(len, by.values())) - min(map(len, by.values())) <= 1
    want = collections.Counter((x[0], len((x[1] or "").encode()) + 1, zlib.crc32((x[1] or "").encode())) for x in ODD)
    assert collections.Counter((r["doc_id"], r["size"], r["text_crc32"]) for r in rows) == want
    assert sharding.assign_shards(none).isEmpty()


# ---- mixing ----


def _u(*parts):
    return int(hashlib.md5("|".join(map(str, parts)).encode()).hexdigest()[:13], 16) / 2**52


def test_mixing_counts(spark, docs, odd, none):
    import math

    data = docs.collect()
    size = collections.Counter()
    for r in data:
        size[r["source"]] += len((r["text"] or "").encode()) + 1
    want, total = sum(v**0.5 for v in size.values()), sum(size.values())
    got = collections.Counter(r["doc_id"] for r in mixing.replicate(docs).select("doc_id").collect())
    for r in data:
        rate, k = size[r["source"]] ** 0.5 / want * total / size[r["source"]], 0
        p = s = math.exp(-rate)
        while s <= _u(r["doc_id"], 3):
            k += 1
            p *= rate / k
            s += p
        assert got[r["doc_id"]] == k
    assert mixing.replicate(none).isEmpty()
    rows = mixing.replicate(odd, {"a": 1.0, "b": 0.0}, total=10_000.0).collect()
    assert 150 < len(rows) / 6 < 600 and {r["source"] for r in rows} == {"a"} and all(0 <= r["copy_no"] < r["n_copies"] for r in rows)
    keys = [r["shuffle_key"] for r in mixing.replicate(docs).select("shuffle_key").collect()]
    assert keys == sorted(keys)


def test_poisson_quantiles(spark):
    df = spark.range(4000).selectExpr("id / 4000.0D AS u")
    from pyspark.sql import functions as F

    for rate in (0.0, 0.3, 1.7, 12.0):
        mean = df.select(mixing.poisson_count(F.lit(rate), F.col("u")).alias("k")).agg(F.avg("k")).first()[0]
        assert abs(mean - rate) < 0.02 * max(1, rate)


# ---- toxicity, quality ----


def test_composed_machine_equals_every_path_through_the_five():
    """The composed machine's best path against all paths through the transducers, one after the other."""
    rng = np.random.default_rng(2)
    fired: collections.Counter = collections.Counter()
    for _ in range(400):
        tags = [str(t) for t in rng.choice(toxicity.ALPHABET, rng.integers(0, 8))]
        own = [float(rng.integers(1, 30)) / 10 if t == "insult" else 0.0 for t in tags]
        values = {p: float(rng.integers(-20, 20)) / 10 for p in toxicity.PRIOR}
        ways = [(tags, [() for _ in tags])]
        for machine in toxicity.STEPS:
            ways = [(out, [x + y for x, y in zip(adds, more, strict=True)]) for symbols, adds in ways for out, more in machine.paths(symbols)]
        totals = [sum(w if p == toxicity.LEXICAL else values[p] for adds, w in zip(way, own, strict=True) for p in adds) for _, way in ways]
        weight, adds = toxicity.best_path(toxicity.MACHINE, tags, own, values)
        assert abs(weight - max(totals)) < 1e-9
        fired.update(adds)
    assert set(fired) == {toxicity.LEXICAL, *toxicity.PRIOR}
    assert len({state for state, _ in toxicity.MACHINE.arcs}) > 20


def test_each_transducer_fires():
    g = toxicity.Grammar({"idio": 2.0}, {"scum": 2.0})
    parameters = lambda text: [c[3] for c in g.clauses(text)]
    for text, want in {
        "what an idiot": {"word": 1}, "you are an idiot": {"word": 1, "aimed": 1}, "idiots, all of them": {"word": 1, "third": 1}, "scum idiot": {"word": 2, "again": 1}, "not an idiot": {"word": 1, "denied": 1},
        "the man said idiot": {"word": 1, "told": 1}, "i will kill you": {"threat": 1}, "je vais te tuer": {"threat": 1}, "te mataré": {"threat": 1}, "i will not kill you": {"threat": 1, "denied": 1}, "he said i will kill them": {"threat": 1, "told": 1},
        "kill the lights": None, "fine words": None, "": None, "sie idiot": {"word": 1, "aimed": 1},
    }.items():
        assert parameters(text) == ([want] if want else []), text
    weight = lambda text: g.clauses(text)[0][2]
    assert weight("you idiot") > weight("what an idiot") > weight("the man said idiot") > 0 and weight("what an idiot") > weight("not an idiot")
    assert [c[:2] for c in g.clauses("fine. What scum! idiots, idiotic")] == [(5, 15), (16, 32)]
    assert g.clauses("scummy fine") == [] and g.score([]) < g.score(g.clauses("idiot scum"))
    assert toxicity.Grammar({}, {}).clauses("idiot") == []


def test_near_copies_are_evidence_once(spark):
    """Sixty near copies of one toxic text teach nothing about their words; a word of many different texts is learned."""
    rng = np.random.default_rng(5)
    words = lambda n: [f"w{''.join(rng.choice(list('abcdefghij'), 6))}" for _ in range(n)]
    copy = words(40)
    rows = [(3 * i, " ".join([*copy, *words(1)]), 1) for i in range(60)] + [(3 * i + 1, " ".join([*words(20), "vile", *words(5)]), 1) for i in range(60)] + [(3 * i + 2, " ".join(words(30)), 0) for i in range(200)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, toxic int")
    g = toxicity.learn(df.select("doc_id", "text"), df.select("doc_id", "toxic"))
    assert set(g.stems) | set(g.words) == {"vile"}


def held_out_rates(spark, rows, label):
    """Share of label 1 that is predicted, and share of the predicted that has it, of held-out rows."""
    labels = spark.read.parquet("/root/testdata/sf0.1/labels.parquet")
    got = rows.join(labels, "doc_id").filter("held_out").select("predicted", label).collect()
    both = sum(p == y == 1 for p, y in got)
    return both / sum(y == 1 for _, y in got), both / sum(p == 1 for p, _ in got)


def test_held_out_documents(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    recall, precision = held_out_rates(spark, toxicity.score(docs, labels), "toxic")
    assert recall >= 0.9 and precision >= 0.9
    recall, precision = held_out_rates(spark, quality.classify(docs, labels), "quality")
    assert recall >= 0.98 and precision >= 0.95


def test_toxicity_and_quality_on_odd_tables(spark, odd, none):
    labels = spark.createDataFrame([(4, 1, 0), (6, 0, 1), (None, 1, 1), (7, None, None)], "doc_id bigint, quality int, toxic int")
    empty = spark.createDataFrame([], "doc_id bigint, quality int, toxic int")
    for lab in (labels, empty):
        for f in (toxicity.score, quality.classify):
            rows = f(odd, lab).collect()
            assert len(rows) == len(ODD) and all(0 <= r["score"] <= 1 for r in rows)
            assert len({r["score"] for r in rows if r["doc_id"] == 7}) == 1
            assert f(none, lab).isEmpty()


def test_learned_on_labels(spark, docs):
    labels = spark.read.parquet(f"{SMALL}/labels.parquet")
    known = {r["doc_id"]: r for r in labels.collect()}
    rows = quality.classify(docs, labels).collect()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in rows)
    right = [r["predicted"] == known[r["doc_id"]]["quality"] for r in rows if r["doc_id"] in known]
    assert sum(right) > 0.9 * len(right)


def test_isotonic():
    x, y = quality.isotonic(np.array([1.0, 2, 3, 4]), np.array([0.0, 1, 0, 1]))
    assert list(y) == [0.0, 0.5, 1.0] and list(x) == [1.0, 2.5, 4.0]


# ---- near duplicates ----


def brute_components(rows, link_at=85):
    sets = []
    for _, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or ""))
        sets.append(frozenset(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else []))
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * both >= link_at * (len(sets[i]) + len(sets[j]) - both):
                a, b = sorted((find(i), find(j)), key=lambda k: rows[k][0])
                root[b] = a
    return [(rows[i][0], len(sets[i]), rows[find(i)][0]) for i in range(len(rows))]


def test_near_duplicates(spark, none):
    rng = np.random.default_rng(3)
    vocabulary = np.array([f"w{i}" for i in range(500)])
    base = rng.choice(vocabulary, 200)
    rows = [(0, None), (1, ""), (2, " \t"), (3, "One two"), (4, "one  TWO"), (5, "É two"), (6, "é two")]
    for i in range(120):  # copies of copies, from nearly equal to just unlike
        words = base.copy()
        words[rng.integers(0, 200, rng.integers(0, 9))] = rng.choice(vocabulary)
        rows.append((10 + i, " ".join(words)))
    rows += [(300 + i, " ".join(base)) for i in range(40)]
    rows += [(400 + i, " ".join([*rng.choice(vocabulary, 120), *base[:40]])) for i in range(30)]
    df = spark.createDataFrame([*rows, (None, "one two")], "doc_id bigint, text string")
    got = sorted(((r["doc_id"], r["n_shingles"], r["component_id"]) for r in dedup.near_duplicates(df).collect() if r["doc_id"] is not None))
    assert got == sorted(brute_components(rows))
    assert dedup.near_duplicates(none).isEmpty()


def test_components_of_a_chain(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(60)] + [(100, 101)], "a bigint, b bigint")
    got = {r["node"]: r["component"] for r in dedup.components(links, common.Scratch(spark, "t")).collect()}
    assert got == {**{i: 0 for i in range(61)}, 100: 100, 101: 100}


def test_circulant_signatures_estimate_similarity():
    c = dedup.Circulant()
    x = np.arange(1000, dtype=np.uint64) * np.uint64(2654435761)
    assert abs((c.signature(x[:800]) == c.signature(x[:1000])).mean() - 0.8) < 0.12


# ---- exact search ----


def check_top_k(spark, rows, k, report=None, columns="vec_id bigint, embedding array<double>"):
    """Against all pairs. Rows that share a vec_id are candidates each; the least of their vectors asks."""
    got = collections.defaultdict(list)
    for r in topk.top_k(spark.createDataFrame(rows, columns), k, report=report).collect():
        got[r["query_id"]].append((r["rank"], -r["score"], r["vec_id"]))
    sound = [(x[0], tuple(np.floor(64 * np.array(x[1], float)).astype(int).tolist())) for x in rows if x[0] is not None and x[1] is not None and all(c is not None and np.isfinite(c) for c in x[1])]
    asking = {}
    for i, q in sound:
        if i % 20 == 0:
            asking[i] = min(asking.get(i, (len(q), q)), (len(q), q))
    for i, (n, q) in asking.items():
        best = sorted((-sum(a * b for a, b in zip(q, v)), j) for j, v in sound if j != i and len(v) == n)[:k]
        assert sorted(got.pop(i, [])) == [(r + 1, *b) for r, b in enumerate(best)]
    assert not got


def test_top_k(spark):
    rng = np.random.default_rng(4)
    v = rng.normal(size=(300, 10)).round(1)
    odd = [(1_000_000, None), (1_000_020, [1.0, None]), (1_000_040, [float("nan")] * 10), (None, v[0].tolist()), (2_000_000, [1.0, 2.0]), (3_000_000, []), (4_000_000, [-1.0]), (4_000_020, [2.0]), (4_000_001, [-3.0])]
    rows = [(i * 5, v[i % 250].tolist()) for i in range(300)] + odd
    rows += [(20, v[9].tolist()), (20, v[1].tolist()), (7, v[8].tolist()), (7, v[8].tolist())]  # repeated ids, as queries and as candidates
    check_top_k(spark, rows, 7)
    clash = [(i, x, 1, 2, "c") for i, x in rows[:60]]
    check_top_k(spark, clash, 3, columns="vec_id bigint, embedding array<double>, no int, dims int, score string")
    assert topk.top_k(spark.createDataFrame([], "vec_id bigint, embedding array<double>")).isEmpty()


def test_top_k_over_many_blocks_touches_few_pairs(spark, monkeypatch):
    for name, value in (("ROW_BLOCK", 64), ("QUERY_BLOCK", 8), ("FAN_IN", 3)):
        monkeypatch.setattr(topk, name, value)
    rng = np.random.default_rng(6)
    v, hot = rng.normal(size=(900, 12)).round(2), rng.normal(size=12).round(2).tolist()
    rows = [(i, v[i].tolist()) for i in range(900)] + [(1000 + i, hot) for i in range(450)]  # a third of all rows share a vector
    report: dict = {}
    check_top_k(spark, rows, 5, report)
    pairs = report["rows"] * report["queries"]
    assert report["rows"] == 906 and report["entries"] < 0.15 * topk.LISTS * pairs and report["reached"] < 0.03 * pairs


# ---- secrets ----

ASSIGN = re.compile(r"""((?ai:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")


def base_spans(t):
    s = [(m.start(), 0, m.end(), "assign") for m in ASSIGN.finditer(t) if len(m[2]) >= 6]
    s += [(m.start(), 1, m.end(), "access") for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 20]
    s += [(m.start(), 2, m.end(), "hex") for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 24]
    return ",".join(f"{k}:{a}:{b}" for a, _, b, k in sorted(s))


def test_secrets(spark, none):
    key = "AKIA" + "Z9" * 9
    cases = ["token=abcdef1", "x password: \"short\" secret='longer_value'", f"👍👍 {key} é{key}", "password=token: abcdefgh", "API_KEY = 0123456789abcdef0123456789abcdef", "a" * 30, "", None, "Token=token=abcdefgh", "ſecret=abcdefgh", "Qw3" * 20, "token=abcdef"]
    rows = [(i, t, "en", f"s{i % 3}") for i, t in enumerate(cases)] + [(100 + i, "token=shared_by_all", "en", f"s{i}") for i in range(6)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string")
    got = {r["doc_id"]: r for r in secrets.find_secrets(df).collect()}
    for i, t, *_ in rows:
        want = base_spans(t or "")
        assert got[i]["base_sha256"] == hashlib.sha256(want.encode()).hexdigest(), (i, want, got[i]["spans"])
        assert set(filter(None, want.split(","))) <= set(got[i]["spans"].split(","))
    assert got[100]["n_examples"] == 1 and got[0]["n_live"] == 1 and got[10]["n_opaque"] == 1
    assert secrets.find_secrets(none).isEmpty()
    clean = texts(secrets.redact(df))
    assert clean[0] == "[secret]" and clean[100] == "[example-secret]" and clean[7] is None and clean[6] == "" and clean[1].startswith("x password: \"short\" [secret]")
    assert clean[2].startswith("👍👍 [secret] é[secret]") and clean[4] == "[secret]"


# ---- packing ----


def test_tokenizer_parts_equal_the_whole():
    from tokenizers import Tokenizer

    t, mine = Tokenizer.from_file(default_tokenizer()), packing.WordTokenizer(default_tokenizer())
    cases = ["", "It's 42 of THEM!! don't—you’ll", "Ünï ß ÉÈ x'S''s 'tis ''", "a b\x85c İ Σς 半導体 <|endoftext|>", "¿qué? ½ ²", "\t\n", "..'re 'll"]
    for got, x in zip(mine.encode(cases), cases, strict=True):
        assert np.frombuffer(got, "<u4").tolist() == t.encode(x, add_special_tokens=False).ids, x


def check_packing(rows, want=None, capacity=2048, tiny=False):
    """Pieces cover each document's ids once, sequences have no gaps, and hardly anything is padded. want: (doc_id, ids) of every document."""
    seq, of = collections.defaultdict(list), collections.defaultdict(list)
    for r in rows:
        assert r["length"] > 0
        seq[r["sequence_id"]].append((r["offset"], r["length"]))
        of[r["doc_id"]].append(r)
    if want is not None:
        docs = collections.defaultdict(list)
        for doc_id, ids in want:
            docs[doc_id].append(ids)
        assert set(docs) == set(of)
        for doc_id, texts in docs.items():
            for n in {len(t) for t in texts}:
                same = [t for t in texts if len(t) == n]
                cover = collections.Counter(x for r in of[doc_id] if r["doc_tokens"] == n for x in range(r["start"], r["start"] + r["length"]))
                assert cover == {x: len(same) for x in range(n)}
            have = {bytes(zlib.crc32(np.array(t[r["start"] : r["start"] + r["length"]], "<u4").tobytes()).to_bytes(4, "big")) for t in texts for r in of[doc_id]}
            assert all(r["ids_crc32"].to_bytes(4, "big") in have for r in of[doc_id])
    padding = 0
    for pieces in seq.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at <= capacity
        padding += 0 if at & (at - 1) == 0 else capacity - at
    assert sorted(seq) == list(range(len(seq)))
    assert tiny or padding <= capacity + 0.001 * sum(r["length"] for r in rows)  # in a table of a few rows each class's only bin may stay unfilled


def test_packing(spark, odd, docs, none):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(default_tokenizer())
    for df in (odd, docs):
        ids = [(r["doc_id"], t.encode(r["text"] or "", add_special_tokens=False).ids + [1]) for r in df.collect()]
        rows = packing.pack(df, default_tokenizer(), with_ids=True).collect()
        check_packing(rows, ids)
        assert all(zlib.crc32(r["ids"]) == r["ids_crc32"] and len(r["ids"]) == 4 * r["length"] for r in rows)
    pieces = collections.Counter(r["doc_id"] for r in rows if r["doc_tokens"] <= 2048)
    assert sum(n == 1 for n in pieces.values()) > 0.6 * len(pieces)  # documents that fit are mostly whole
    clash = docs.limit(20).selectExpr("*", "1 AS row", "2 AS pick", "'x' AS class", "3 AS sequence_id")
    check_packing(packing.pack(clash, default_tokenizer()).collect(), tiny=True)
    assert packing.pack(none, default_tokenizer()).isEmpty()


def test_packing_fills_every_gap(spark, monkeypatch):
    """The line of gaps over several parts, with lengths at the classes' edges, in small sequences."""
    monkeypatch.setattr(packing, "LINE", 64)
    rng = np.random.default_rng(8)
    lengths = [*range(1, 80), *([33] * 60), *rng.integers(1, 64, 150).tolist(), 1000]
    df = spark.createDataFrame([(i, " ".join(["the"] * (n - 1))) for i, n in enumerate(lengths)], "doc_id bigint, text string")
    the = packing.WordTokenizer.of(default_tokenizer()).encode(["the"])[0]
    assert len(the) == 4
    rows = packing.pack(df, default_tokenizer(), capacity=64).collect()
    check_packing(rows, [(i, [int.from_bytes(the, "little")] * (n - 1) + [1]) for i, n in enumerate(lengths)], 64)


# ---- media ----


def test_sequences(spark):
    html = '<p>One <b>two</b></p><figure><img src="a.png" alt="x"><figcaption>The <i>cap</i></figcaption></figure>tail<script>no</script><img src=b.png><p>end'
    got = media.parse_sequence(html)
    assert [(x["pos"], x["kind"], x["text"], x["ref"], x["caption"]) for x in got] == [(0, "text", "One two", None, None), (1, "media", None, "a.png", "The cap"), (2, "text", "tail", None, None), (3, "media", None, "b.png", None), (4, "text", "end", None, None)]
    assert media.parse_sequence(None) == [] and media.parse_sequence("<<<p") is not None
    rows = media.sequences(spark.createDataFrame([(1, html), (2, None)], "page_id bigint, html string")).collect()
    assert len(rows) == 2 and len({r["page_id"]: r for r in rows}[1]["items"]) == 5


def test_sequences_of_pages(spark):
    """Every given page: text runs and media in the order of the markup, against a reading by patterns."""
    pages = spark.read.parquet(f"{SMALL}/pages.parquet")
    for r in media.sequences(pages).join(pages.select("page_id", "html"), "page_id").collect():
        refs = re.findall(r"<(?:img|video|audio|source|embed)\b[^>]*\bsrc=[\"']?([^\"'\s>]+)", r["html"] or "", re.I)
        assert [x["ref"] for x in r["items"] if x["kind"] == "media"] == refs
        assert [x["pos"] for x in r["items"]] == list(range(len(r["items"]))) and all(x["text"] for x in r["items"] if x["kind"] == "text")


def test_media_round_trip(spark, odd, none):
    rows = media.document_media(odd).collect()
    want = collections.Counter()
    for x in ODD:
        raw = (x[1] or "").encode()
        payload = raw + b"\xff" * (-len(raw) % 576 if raw else 576)
        want[x[0], len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:])] += 1
    assert collections.Counter((r["doc_id"], r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) for r in rows) == want
    squeeze = lambda t: re.sub(r"\s+", " ", t or "").strip()
    have = collections.Counter()
    for r in rows:  # the runs around the image are the text, in order, whatever its marks
        assert r["caption"] == f"document {r['doc_id']}" and r["pos"] == (r["text_before"] is not None) and r["n_items"] == 1 + (r["text_before"] is not None) + (r["text_after"] is not None)
        have[r["doc_id"], squeeze(f"{r['text_before'] or ''} {r['text_after'] or ''}")] += 1
    assert have == collections.Counter((x[0], squeeze(x[1])) for x in ODD)
    marked = spark.createDataFrame([(1, "a < b & c <p>d</p> &amp; <img src=x> e", 1, "r", "k")], "doc_id bigint, text string, pos int, ref string, items string")
    assert [(r["text_before"], r["text_after"]) for r in media.document_media(marked).collect()] == [("a < b & c <p>d</p> &amp;", "<img src=x> e")]
    assert media.document_media(none).isEmpty()
    with pytest.raises(ValueError):
        media.decode_image(media.encode_image(b"x" * 576)[:-8] + b"damaged!")


def test_hot_groups_join_like_others(spark):
    rows = spark.range(5000).selectExpr("id", "CASE WHEN id % 3 = 0 THEN 'hot' ELSE concat('k', id % 1900) END AS key")
    groups = rows.groupBy("key").count().selectExpr("key", "count AS n", "length(key) AS v")
    got = common.join_groups(rows, common.Scratch(spark, "t").save(groups, "g"), "key", "n", rows["id"], most=10)
    assert got.count() == 5000 and got.filter("v <> length(key) OR v IS NULL").isEmpty()


def test_pipeline_runs(spark, docs):
    import corpus_pipeline

    rows = corpus_pipeline.run(spark, SMALL).collect()
    check_packing(rows)
    assert {r["doc_id"] for r in rows} <= {r["doc_id"] for r in docs.collect()}


PIPELINE = "doc_id bigint, text string, lang string, source string, n_chars bigint, kept string, score double, _dedup_id int"
COPY = "Eins zwei drei vier fünf sechs sieben acht neun zehn elf zwölf"


def pipeline_rows():
    base = [(*r[:5], "x", 0.5, 1) for r in ODD]
    more = [(20, COPY), (21, COPY), (21, COPY), (None, COPY), (22, COPY + " dreizehn"), (23, "something else of five words"), (23, "another text under one id"), (None, "only a null id here"), (None, "only a null id here"), (25, "my token=abc123def456ghi and more"), (26, " ")]
    return base + [(i, t, "de", "b", len(t), "y", 0.1, 2) for i, t in more]


@pytest.fixture(scope="module")
def stages(spark):
    """Input and output of each stage over the odd rows, written and read as the pipeline does."""
    import corpus_pipeline

    made, docs = [], spark.createDataFrame(pipeline_rows(), PIPELINE)
    scratch = common.Scratch(spark, "stages")
    for name, f in corpus_pipeline.STAGES:
        out = scratch.save(f(spark, docs, SMALL), name)
        made.append((name, [tuple(r[c] for c in corpus_pipeline.COLUMNS) for r in docs.collect()], [r.asDict() for r in out.collect()]))
        docs = out
    return {name: (a, b) for name, a, b in made}


def columns(rows):
    return collections.Counter((r["doc_id"], r["text"], r["lang"], r["source"], r["n_chars"]) for r in rows)


def test_stage_quality(spark, stages):
    before, after = stages["quality"]
    docs, labels = spark.read.parquet(f"{SMALL}/documents.parquet"), spark.read.parquet(f"{SMALL}/labels.parquet")
    odd = spark.createDataFrame(pipeline_rows(), PIPELINE)
    model = quality.fit(odd, labels)
    want = collections.Counter(r for r in before if model.score(np.asarray([quality.statistics(r[1] or "")]))[0] >= 0.3)
    assert columns(after) == want
    # and over the given table: rows of the query that scores every document say which stay
    kept = {r["doc_id"] for r in quality.keep_good(docs, labels).collect()}
    assert kept == {r["doc_id"] for r in quality.classify(docs, labels).filter("predicted = 1").collect()} and 0 < len(kept) < docs.count()


def brute_dedup(rows, link_at=80):
    """Of each component of rows, one stays: the smallest id, null last; rows without words stay all."""
    import corpus_pipeline  # noqa: F401

    numbered = [(k, r[1]) for k, r in enumerate(rows)]
    named = brute_components(numbered, link_at)
    groups = collections.defaultdict(list)
    for (k, n, root), r in zip(named, rows, strict=True):
        groups[root if n else f"alone {k}"].append(r)
    ids = lambda r: (r[0] is None, r[0] or 0)
    return [(min(map(ids, g)), {r[1] for r in g if ids(r) == min(map(ids, g))}) for g in groups.values()]


def test_stage_near_dedup(stages):
    before, after = stages["near_dedup"]
    want = brute_dedup(before)
    got = collections.Counter((r["doc_id"], r["text"]) for r in after)
    assert len(after) == len(want)
    for (none, doc_id), texts in want:
        hit = next(t for t in texts if got[None if none else doc_id, t] > 0)
        got[None if none else doc_id, hit] -= 1
    assert not +got and set(columns(after)) <= set(before)


def test_stage_secrets_and_mixing(stages):
    before, after = stages["secrets"]
    change = lambda t: None if t is None else re.sub(r"token=\S{6,}", "[secret]", t)
    assert columns(after) == collections.Counter((i, change(t), la, so, None if t is None else len(change(t))) for i, t, la, so, _ in before)
    import math

    before, after = stages["mixing"]
    size = collections.Counter()
    for r in before:
        size[r[3]] += len((r[1] or "").encode()) + 1
    want, total = sum(v**0.5 for v in size.values()), sum(size.values())
    counts = collections.Counter()
    for r in before:
        rate, k = round(size[r[3]] ** 0.5 / want * total / size[r[3]], 12), 0
        parts = math.ceil(rate / mixing.MOST_MEAN)
        for j in range(1, parts + 1):
            u, n = _u("" if r[0] is None else r[0], 3, *[j] * (parts > 1)), 0
            p = s = math.exp(-rate / parts)
            while s <= u:
                n += 1
                p *= rate / parts / n
                s += p
            k += n
        counts[r] += k
    assert columns(after) == +counts


def test_stage_packing(stages):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(default_tokenizer())
    before, after = stages["packing"]
    check_packing(after, [(r[0], t.encode(r[1] or "", add_special_tokens=False).ids + [1]) for r in before], tiny=True)


def test_pipeline_of_an_empty_table(spark):
    import corpus_pipeline

    docs = spark.createDataFrame([], PIPELINE)
    scratch = common.Scratch(spark, "empty")
    for name, f in corpus_pipeline.STAGES:
        docs = scratch.save(f(spark, docs, SMALL), name)
        assert docs.isEmpty()


def test_pipeline_links_near_copies_from_80_per_cent(spark):
    import corpus_pipeline

    rows = []
    for i, changed in enumerate((10, 11, 12)):  # of 100 shingles: similarity 90/110, 89/111 and 88/112
        words = [f"d{i}w{k}" for k in range(104)]
        rows += [(2 * i, " ".join(words)), (2 * i + 1, " ".join(words[:-changed] + [f"x{i}y{k}" for k in range(changed)]))]
    docs = spark.createDataFrame([(i, t, "en", "a", len(t)) for i, t in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    assert sorted(r["doc_id"] for r in corpus_pipeline.without_near_duplicates(spark, docs, SMALL).collect()) == [0, 2, 4, 5]
    assert dedup.near_duplicates(docs.select("doc_id", "text")).filter("not kept").isEmpty()  # op5 stays at 85
