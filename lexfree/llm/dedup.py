"""Near duplicates by circulant MinHash, with exact confirmation and connected components."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache
from itertools import count

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, join_groups, release, slices, spread

WIDTH = 5
#: Places of the permutations.
PLACES = 1 << 20
BANDS, ROWS = 32, 5
#: Documents are linked at LINK_AT per cent of similarity.
LINK_AT = 85

#: Bytes that are hashed at a time, as far as words allow.
PIECE = 1 << 16

_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def _finish(x: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
        x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
        return x ^ (x >> np.uint64(33))


class Hasher:
    """64-bit hashes of words, shingles and sets, over the bytes of many texts at once."""

    def __init__(self, seed: int = 11, length: int = 1 << 17):
        rng = np.random.default_rng(seed)
        self.letter = rng.integers(1, 2**63, 256, dtype=np.uint64)
        self.p = int(rng.integers(1, 2**60)) * 8 + 3
        self.weights = rng.integers(1, 2**62, WIDTH, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self._grow(length)

    def _grow(self, length: int) -> None:
        """Powers of p and of its inverse modulo 2^64."""
        def powers(base: int) -> np.ndarray:
            out = np.ones(length, np.uint64)
            out[1:] = np.uint64(base % 2**64)
            with np.errstate(over="ignore"):
                return np.cumprod(out, dtype=np.uint64)

        self.up, self.down = powers(self.p), powers(pow(self.p, -1, 2**64))

    def words(self, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Starts and hashes of the words among these bytes, of pieces that end at gaps, so that memory stays small."""
        out, at, gaps = [], 0, np.flatnonzero(_SPACE[data])
        while at < len(data):
            k = np.searchsorted(gaps, at + PIECE)
            end = int(gaps[k]) if k < len(gaps) else len(data)
            start, h = self._words(data[at:end])
            out.append((start + at, h))
            at = end
        return (np.concatenate([x[0] for x in out]), np.concatenate([x[1] for x in out])) if out else self._words(data)

    def _words(self, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if len(data) > len(self.up):
            self._grow(2 * len(data))
        gap = _SPACE[data]
        edge = np.flatnonzero(np.diff(np.concatenate([[True], gap, [True]]).view(np.int8)))
        start, end = edge[::2], edge[1::2]
        with np.errstate(over="ignore"):
            sums = np.cumsum(self.letter[data] * self.up[: len(data)], dtype=np.uint64)
            before = np.where(start > 0, sums[start - 1], np.uint64(0)) if len(start) else sums[:0]
            h = (sums[end - 1] - before) * self.down[start] + (end - start).astype(np.uint64)
        return start, _finish(h)

    def shingles(self, texts: list[str]) -> list[np.ndarray]:
        """The sorted distinct shingle hashes of each text."""
        raw = [t.encode("utf-8", "surrogatepass").lower() for t in texts]  # on bytes, lower() changes A-Z alone
        data = np.frombuffer(b"\n".join(raw), np.uint8)
        start, h = self.words(data)
        bounds = np.searchsorted(start, np.concatenate([[0], np.cumsum([len(r) + 1 for r in raw])]))
        out = []
        with np.errstate(over="ignore"):
            n = len(h) - WIDTH + 1
            runs = sum((h[k : k + n] * self.weights[k] for k in range(WIDTH)), np.zeros(max(n, 0), np.uint64)) if n > 0 else h[:0]
            runs = _finish(runs)
            for a, b in zip(bounds[:-1], bounds[1:], strict=True):
                if b - a >= WIDTH:
                    out.append(np.unique(runs[a : b - WIDTH + 1]))
                elif b > a:
                    out.append(_finish((h[a:b] * self.weights[: b - a]).sum(keepdims=True) + np.uint64(b - a)))
                else:
                    out.append(h[:0])
        return out


class Circulant:
    """MinHash coordinates from two permutations: the first scatters the set's places, and coordinate k takes the least value that
    the second, shifted by k, gives to them. A place's values for all k lie side by side in the second permutation."""

    def __init__(self, coordinates: int = BANDS * ROWS, seed: int = 12):
        rng = np.random.default_rng(seed)
        self.scatter = rng.permutation(PLACES).astype(np.int32)
        second = rng.permutation(PLACES).astype(np.int32)
        self.windows = np.lib.stride_tricks.sliding_window_view(np.concatenate([second, second[:coordinates]]), coordinates)

    def signature(self, shingles: np.ndarray, block: int = 4096) -> np.ndarray:
        at = self.scatter[(shingles % np.uint64(PLACES)).astype(np.int64)]
        least = self.windows[at[:block]].min(axis=0)
        for k in range(block, len(at), block):
            np.minimum(least, self.windows[at[k : k + block]].min(axis=0), out=least)
        return least


@lru_cache(1)
def _tools() -> tuple[Hasher, Circulant]:
    return Hasher(), Circulant()


def finger(shingles: np.ndarray) -> bytes | None:
    """Digest that names a set; None for the empty one."""
    return hashlib.blake2b(shingles.tobytes(), digest_size=16).digest() if len(shingles) else None


def bands(signatures: np.ndarray) -> np.ndarray:
    """A 64-bit key for each band (columns) of each signature (rows)."""
    parts = signatures.reshape(len(signatures), BANDS, ROWS).astype(np.uint64)
    with np.errstate(over="ignore"):
        key = np.full(parts.shape[:2], np.uint64(0x51ED270B), np.uint64) + np.arange(BANDS, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        for r in range(ROWS):
            key = _finish(key + parts[:, :, r] + np.uint64(1))
    return key.astype(np.int64)


def row_key() -> Column:
    """A hash of a row's id and text: equal for repeated rows alone, so rows of a text that many ids share are spread."""
    return F.xxhash64(F.col("doc_id").cast("bigint"), F.coalesce("text", F.lit("")))


def sketches(docs: DataFrame) -> DataFrame:
    """doc_id, key (row_key), n_shingles, finger (digest of the set) and bands of every row of docs (doc_id, text); no finger without words."""
    import pyarrow as pa

    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, circulant = _tools()
        for b in batches:
            for i, j in slices(b, 1, most_rows=128, most_bytes=1 << 20):
                sets = hasher.shingles([x or "" for x in b.column(1).slice(i, j - i).to_pylist()])
                keys = bands(np.stack([circulant.signature(s) if len(s) else np.zeros(BANDS * ROWS, np.int32) for s in sets]))
                fingers = [finger(s) for s in sets]
                flat = pa.array(keys.reshape(-1), pa.int64())
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, len(flat) + 1, BANDS), pa.int32()), flat)
                own = [b.column(c).slice(i, j - i) for c in (0, 2)]
                yield pa.RecordBatch.from_arrays([*own, pa.array([len(s) for s in sets], pa.int64()), pa.array(fingers, pa.binary()), lists], names=["doc_id", "key", "n_shingles", "finger", "bands"])
        release()

    rows = docs.select(F.col("doc_id").cast("bigint"), "text", row_key().alias("key"))
    return spread(rows).mapInArrow(sketch, "doc_id bigint, key bigint, n_shingles bigint, finger binary, bands array<bigint>")


def shingle_sets(docs: DataFrame) -> DataFrame:
    """id (digest of the set) and shingles of docs (text)."""
    import pyarrow as pa

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, _ = _tools()
        for b in batches:
            for i, j in slices(b, 0, most_rows=128, most_bytes=1 << 20):
                found = hasher.shingles([x or "" for x in b.column(0).slice(i, j - i).to_pylist()])
                yield pa.RecordBatch.from_arrays([pa.array([finger(s) for s in found], pa.binary()), pa.array([s.astype(np.int64) for s in found], pa.list_(pa.int64()))], names=["id", "shingles"])
        release()

    return docs.mapInArrow(sets, "id binary, shingles array<bigint>")


def components(links: DataFrame, scratch: Scratch, rounds: int = 50, name: str = "cc") -> DataFrame:
    """node and component (its smallest reachable node) of every node of links (a, b).

    Each round, a node takes the least label among its own and its neighbours', then its label's label. Rounds end when no label
    changes; labels halve their distance to the root each time, so chains take a logarithm of their length."""
    both = scratch.save(links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), f"{name}-both")
    kind = both.schema["a"].dataType
    labels = scratch.save(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("label")), f"{name}-0")
    for k in range(1, rounds):
        near = both.join(labels, both["b"] == labels["node"]).select(F.col("a").alias("node"), "label", F.lit(None).cast(kind).alias("old"))
        # the label's own label, and to the old label what its neighbours have: roots move as well as leaves
        step = near.union(labels.select("node", "label", F.col("label").alias("old"))).groupBy("node").agg(F.min("label").alias("low"), F.max("old").alias("old"))
        step = scratch.save(step, f"{name}-near")
        hook = step.filter("low < old").groupBy(F.col("old").alias("root")).agg(F.min("low").alias("to"))
        # written first: both sides of the next join are then plain scans, of which Spark can split a hot label's rows
        step = scratch.save(step.join(hook, step["node"] == hook["root"], "left").select("node", F.least("low", F.coalesce("to", "low")).alias("low"), "old"), f"{name}-step")
        jump = step.select(F.col("node").alias("at"), F.col("low").alias("further"))
        step = step.join(jump, step["low"] == jump["at"], "left").select("node", F.least("low", F.coalesce("further", "low")).alias("label"), "old")
        new = scratch.save(step, f"{name}-{k}")
        scratch.drop(f"{name}-{k - 1}")
        labels = new.select("node", "label")
        if new.filter("label < old").isEmpty():
            break
    else:
        raise RuntimeError("labels did not settle")
    scratch.drop(f"{name}-both", f"{name}-near", f"{name}-step")
    return labels.select("node", F.col("label").alias("component"))


def near_duplicates(docs: DataFrame, link_at: int = LINK_AT) -> DataFrame:
    """doc_id, n_shingles, component_id and kept of every row of docs (doc_id, text).

    Rows with equal sets are one class, named by the digest of the set. Classes that share a band meet in that band's bucket. A
    bucket's pairs are taken up by leaders: in round i, up to GROWTH^i members that have not led before are each held against the
    members of other components so far; then buckets of one component are done. So a large group of near copies, which its first
    leaders join up, costs a few comparisons for each member, and yet every pair that still matters is compared: rounds go on
    until each bucket is of one component or all its members have led. Pairs whose set sizes alone rule out the link are not
    compared; the others are confirmed on full sets. A band misses a pair of similarity 0.85 so seldom that all 32 miss one
    in 10^8.

    A null or empty text, or one without words, has an empty set and is its own component. Rows with null ids are linked with nothing.
    Rows of one id but different texts each belong to their own text's component. Repeated rows come back repeated. An empty table
    gives no rows. Other columns are left out."""
    scratch = Scratch(docs.sparkSession, "dedup")
    rows = scratch.save(sketches(docs.filter("doc_id is not null")), "sketches")
    classes, named = _components_of_classes(docs, rows, scratch, link_at)
    first = named.groupBy("component").agg(F.min("doc_id").alias("component_id"), F.sum("rows").alias("size")).filter("size > 1")
    named = scratch.save(named.join(first, "component").select(F.hex("id").alias("key"), "rows", "component_id"), "named")
    rows = rows.select("doc_id", "n_shingles", F.hex("finger").alias("key"))
    out = join_groups(rows, named, "key", "rows", F.col("doc_id"))
    apart = sketches(docs.filter("doc_id is null")).select("doc_id", "n_shingles", F.lit(None).cast("string").alias("key"), F.lit(None).cast("bigint").alias("component_id"))
    component = F.coalesce("component_id", "doc_id")
    return out.select("doc_id", "n_shingles", "key", "component_id").union(apart).select("doc_id", "n_shingles", component.alias("component_id"), component.eqNullSafe(F.col("doc_id")).alias("kept"))


def _components_of_classes(docs: DataFrame, rows: DataFrame, scratch: Scratch, link_at: int) -> tuple[DataFrame, DataFrame]:
    """The classes (rows of one set) of sketched rows, and id, doc_id (the least), rows and component of each."""
    least = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "key"))
    classes = rows.filter(F.col("finger").isNotNull()).groupBy(F.col("finger").alias("id")).agg(least.alias("rep"), F.count(F.lit(1)).alias("rows"), F.first("n_shingles").alias("n"), F.first("bands").alias("bands"))
    classes = scratch.save(classes.select("id", F.col("rep.doc_id").alias("doc_id"), F.col("rep.key").alias("key"), "rows", "n", "bands"), "classes")
    found = components(_links(docs, classes, scratch, link_at), scratch)
    named = classes.select("id", "doc_id", "key", "rows").join(found, F.col("id") == F.col("node"), "left")
    return classes, scratch.save(named.select("id", "doc_id", "key", "rows", F.coalesce("component", "id").alias("component")), "components")


#: Rows of a filter (two numbers each) that may be broadcast; a longer one is joined by a shuffle.
MOST_BROADCAST = 2_000_000


def _marked(docs: DataFrame, keys: DataFrame, how: str) -> DataFrame:
    """docs (with _dedup_id and _dedup_key) with or without the rows whose id and key are among keys: a written table of no_id, id, key."""
    keys = F.broadcast(keys) if keys.count() <= MOST_BROADCAST else keys
    return docs.join(keys, (docs["_dedup_id"].eqNullSafe(keys["id"])) & (docs["_dedup_key"] == keys["key"]), how)


def without_near_duplicates(docs: DataFrame, link_at: int = LINK_AT) -> DataFrame:
    """The rows of docs (doc_id, text and any other columns) that stay when one row of each group of near duplicates does.

    Of a group, the row with the smallest id stays, null ids last, then that with the smallest hash of its text. Rows that repeat a row that
    stays, id and text alike, go too, whatever their other columns hold; so of rows that share an id but not a text, each is judged by its
    own text. Rows without words (null, empty, blanks) are linked with nothing and stay, repeated or not. An empty table stays empty.

    Only ids and hashes of the rows that go are joined with the texts; they are broadcast up to MOST_BROADCAST."""
    names, spark = docs.columns, docs.sparkSession
    scratch, result = Scratch(spark, "dedup"), Scratch(spark, "duplicates")
    rows = scratch.save(sketches(docs), "sketches")
    _, named = _components_of_classes(docs, rows, scratch, link_at)
    order = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "key")
    stays = named.groupBy("component").agg(F.min(order).alias("stays"), F.sum("rows").alias("size")).filter("size > 1")
    losers = scratch.save(named.join(stays, "component").select(F.hex("id").alias("finger"), "rows", F.col("stays.doc_id").alias("s_id"), F.col("stays.key").alias("s_key"), F.lit(True).alias("grouped")), "grouped")
    held = join_groups(rows.filter("finger is not null").select("doc_id", "key", F.hex("finger").alias("finger")), losers, "finger", "rows", F.col("key")).filter("grouped")
    own = F.col("doc_id").eqNullSafe(F.col("s_id")) & (F.col("key") == F.col("s_key"))
    held = held.groupBy(F.col("doc_id").alias("id"), "key").agg(F.first(own).alias("own"), F.count(F.lit(1)).alias("n"))
    held = result.save(held, "held")
    scratch.close()
    docs = docs.select("*", F.col("doc_id").cast("bigint").alias("_dedup_id"), row_key().alias("_dedup_key"))
    gone, again = held.filter("not own").select("id", "key"), held.filter("own and n > 1").select("id", "key")
    rest = _marked(docs, gone, "left_anti")
    if again.isEmpty():
        return rest.select(*names)
    once = _marked(rest, again, "left_semi").dropDuplicates(["_dedup_id", "_dedup_key"])
    return _marked(rest, again, "left_anti").select(*names).union(once.select(*names))


#: Leaders of a bucket in a round: GROWTH to the power of the round.
GROWTH = 16


def _links(docs: DataFrame, classes: DataFrame, scratch: Scratch, link_at: int) -> DataFrame:
    """Confirmed links (a, b) between class representatives.

    The first round makes narrow pairs, at most one for each member of a bucket. Later rounds confirm whole cells of members and leaders at
    once, so only links come out, however many members a group has."""
    entries = classes.select(F.explode("bands").alias("bucket"), "id", "n")
    shared = classes.select(F.explode("bands").alias("bucket")).groupBy("bucket").agg(F.count(F.lit(1)).alias("members")).filter("members > 1").select("bucket")
    members = scratch.save(entries.join(shared, "bucket", "left_semi"), "members-0")
    # texts of those that meet others, one for each class
    reps = members.select("id").distinct().join(classes.select("id", "key"), "id").select("key").distinct()
    texts = docs.select("text", row_key().alias("key")).join(reps, "key", "left_semi").select("text")
    sets = scratch.save(shingle_sets(texts).dropDuplicates(["id"]), "sets")
    links = labels = None
    for k in count():
        # each round takes a leader at least from every open bucket, so this comes to an end
        if members.isEmpty():
            break
        at = members.withColumn("label", F.col("id")) if labels is None else members.join(labels, members["id"] == labels["node"], "left").select("bucket", "id", "n", F.coalesce("label", "id").alias("label"))
        at = scratch.save(at, f"at-{k}")
        # buckets of more than one component, and in them members that may still lead
        open_ = at.groupBy("bucket").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).filter("lo < hi").select("bucket")
        at = scratch.save(at.join(open_, "bucket", "left_semi"), f"open-{k}")
        salt = F.pmod(F.xxhash64("id"), F.lit(GROWTH ** min(k, 15)))
        leaders = at.groupBy("bucket", salt.alias("salt")).agg(F.min(F.struct("id", "n", "label")).alias("lead"))
        leaders = scratch.save(leaders.select("bucket", F.col("lead.id").alias("lead"), F.col("lead.n").alias("lead_n"), F.col("lead.label").alias("lead_label")), f"leaders-{k}")
        may = (F.col("label") != F.col("lead_label")) & (100 * F.least("n", "lead_n") >= link_at * F.greatest("n", "lead_n"))
        both = F.size(F.array_intersect("lead_set", "shingles"))
        linked = 100 * both >= link_at * (F.col("n") + F.col("lead_n") - both)
        if not k:
            pairs = at.join(leaders, "bucket").filter(may).select(F.least("id", "lead").alias("a"), F.greatest("id", "lead").alias("b")).distinct()
            left, right = sets.select(F.col("id").alias("a"), F.col("shingles").alias("lead_set")), sets.select(F.col("id").alias("b"), "shingles")
            rows = pairs.join(left, "a").join(right, "b").withColumn("n", F.size("shingles")).withColumn("lead_n", F.size("lead_set")).filter(linked)
        else:
            rows = _confirm_in_cells(at, leaders, sets, scratch, link_at, k)
        confirmed = scratch.save(rows.select("a", "b"), f"links-{k}")
        links = confirmed if links is None else links.union(confirmed)
        members = scratch.save(at.join(leaders.select("bucket", F.col("lead").alias("id")), ["bucket", "id"], "left_anti").select("bucket", "id", "n"), f"members-{k + 1}")
        scratch.drop(f"at-{k}", f"members-{k}", f"leaders-{k}", f"open-{k}")
        labels = _relabel(labels, confirmed, scratch, k)
    return docs.sparkSession.createDataFrame([], "a binary, b binary") if links is None else links


#: Shingles of the members, and of the leaders, of one bucket in a cell (about: parts are dealt by a hash, and a set stays whole).
CELL, HEADS = 1 << 18, 1 << 17


def _confirm_in_cells(at: DataFrame, leaders: DataFrame, sets: DataFrame, scratch: Scratch, link_at: int, k: int) -> DataFrame:
    """Links (a, b) between members and leaders of a bucket that are of different components.

    A large bucket is cut into cells of about CELL shingles of members and HEADS of leaders; small buckets share cells. So a task holds a
    bounded size of sets at a time, and counts of shared shingles come from one pass over the members' sets for each leader."""
    sizes = at.groupBy("bucket").agg(F.sum("n").alias("m")).join(leaders.groupBy("bucket").agg(F.sum("lead_n").alias("h")), "bucket")
    small = max(1, (at.agg(F.sum("n")).first()[0] or 0) // CELL)
    cell = F.when(F.col("m") <= CELL, F.pmod(F.xxhash64("bucket"), F.lit(small))).otherwise(F.col("bucket"))
    ceil = lambda c, n: F.ceil(F.col(c) / n).cast("int")
    sizes = scratch.save(sizes.select("bucket", cell.alias("cell"), ceil("m", CELL).alias("m_parts"), ceil("h", HEADS).alias("h_parts")), f"sizes-{k}")
    parts = lambda c: F.explode(F.sequence(F.lit(0), F.col(c) - 1))
    part = lambda c, n: F.pmod(F.xxhash64(c, F.lit(7)), F.col(n)).cast("int")
    members = at.join(sizes, "bucket").select("bucket", "id", "label", "cell", part("id", "m_parts").alias("mp"), parts("h_parts").alias("hp")).join(sets, "id")
    heads = leaders.join(sizes, "bucket").select("bucket", F.col("lead").alias("id"), F.col("lead_label").alias("label"), "cell", parts("m_parts").alias("mp"), part("lead", "h_parts").alias("hp")).join(sets, "id")
    heads = heads.select(*[F.col(c).alias(f"h_{c}") for c in heads.columns])  # names of their own: both sides come from the same tables

    def confirm(m, h):
        import pandas as pd

        out: list[tuple[bytes, bytes]] = []
        h = h.rename(columns=lambda c: c.removeprefix("h_"))
        known, _ = pd.factorize(pd.concat([m["label"], h["label"]]))
        m_label, h_label = known[: len(m)], known[len(m) :]
        in_bucket = m.groupby("bucket").indices
        for bucket, chosen in h.groupby("bucket").indices.items():
            rows = in_bucket.get(bucket)
            if rows is None:
                continue
            own = [m["shingles"].iat[i] for i in rows]
            n = np.array([len(x) for x in own])
            vocabulary, place = np.unique(np.concatenate(own), return_inverse=True)
            starts = np.concatenate([[0], np.cumsum(n)[:-1]])
            for j in chosen:
                other = m_label[rows] != h_label[j]
                if not other.any():
                    continue
                lead = h["shingles"].iat[j]
                spots = np.minimum(np.searchsorted(vocabulary, lead), len(vocabulary) - 1)
                mark = np.zeros(len(vocabulary), np.int32)
                mark[spots[vocabulary[spots] == lead]] = 1
                both = np.add.reduceat(mark[place], starts)
                for i in rows[other & (100 * both >= link_at * (n + len(lead) - both))]:
                    out.append(tuple(sorted((m["id"].iat[i], h["id"].iat[j]))))
        return pd.DataFrame(sorted(set(out)), columns=["a", "b"])

    keys = ["cell", "mp", "hp"]
    return members.groupBy(*keys).cogroup(heads.groupBy(*[f"h_{c}" for c in keys])).applyInPandas(confirm, "a binary, b binary").distinct()


def _relabel(labels: DataFrame | None, confirmed: DataFrame, scratch: Scratch, k: int) -> DataFrame:
    """Labels of nodes after new links: equal labels are surely of one component; the other way round need not hold, which costs
    comparisons but no link."""
    if labels is not None:
        old = lambda c: F.coalesce(F.col(f"l{c}.label"), F.col(c))
        edges = confirmed.join(labels.alias("la"), F.col("a") == F.col("la.node"), "left").join(labels.alias("lb"), F.col("b") == F.col("lb.node"), "left").select(old("a").alias("a"), old("b").alias("b")).filter("a <> b")
        known = labels
    else:
        edges, known = confirmed, None
    if known is not None and edges.isEmpty():
        return known
    found = components(edges, scratch, name=f"cc{k}")
    if known is None:
        return scratch.save(found.select("node", F.col("component").alias("label")), f"labels-{k}")
    moved = known.join(found.select(F.col("node").alias("was"), "component"), F.col("label") == F.col("was"), "left").select("node", F.coalesce("component", "label").alias("label"))
    fresh = found.join(known.select("node"), "node", "left_anti").select("node", F.col("component").alias("label"))
    return scratch.save(moved.union(fresh), f"labels-{k}")
