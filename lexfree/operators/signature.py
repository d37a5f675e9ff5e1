"""The character signature file: codes, document signatures, bit slices, probes.

A document's signature is the set of bits of its characters and adjacent pairs. It is stored by bit: a slice is a bitmap over a bucket
of 32,768 documents, so a bucket is the unit in which slices are joined, stored, and added to."""

from __future__ import annotations

from collections import Counter
from operator import add

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.chars import char_array, char_class, gram_array
from ..functions.expgolomb import bitmap_positions, eg_decode, eg_encode
from ..plans.lineage import hinted
from ..plans.params import DEFAULT_LAYOUT, SignatureLayout

#: Documents in a bucket: the size of Spark's bitmaps.
BUCKET = 32_768


def feature_array(body: str, layout: SignatureLayout = DEFAULT_LAYOUT) -> Column:
    """Distinct features of a text: its characters, pairs and, with trigram bits, trigrams."""
    parts = [char_array(body), gram_array(body, 2)] + [gram_array(body, 3)] * (layout.trigram_bits > 0)
    return F.array_distinct(F.concat(*parts))


def doc_features(corpus: DataFrame, layout: SignatureLayout = DEFAULT_LAYOUT) -> DataFrame:
    return corpus.select("ord", F.explode(feature_array("body", layout)).alias("feature"))


def feature_class(feature: Column) -> Column:
    """Class code of a feature: of one character, of a pair of them, or 3."""
    c1, c2 = char_class(F.substring(feature, 1, 1)), char_class(F.substring(feature, 2, 1))
    return F.when(F.length(feature) == 1, c1).when(F.length(feature) == 2, F.concat(c1, c2)).otherwise("3")


def _range(feature: Column, layout: SignatureLayout, which: int) -> Column:
    ranges = layout.ranges()
    code, n = feature_class(feature), F.length(feature)
    out = F.when(F.lit(False), F.lit(0))
    for c, r in ranges.items():
        if c not in "123":
            out = out.when(code == c, F.lit(r[which]))
    for c in "123":
        if c in ranges:
            out = out.when(n == int(c), F.lit(ranges[c][which]))
    return out


def md5_number(text: Column) -> Column:
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("bigint")


def code_hash(features: DataFrame, layout: SignatureLayout = DEFAULT_LAYOUT) -> DataFrame:
    """feature and bit, placed by hash inside the range of its class."""
    f = F.col("feature")
    return features.select("feature", (_range(f, layout, 0) + F.pmod(md5_number(f), _range(f, layout, 1))).cast("int").alias("bit"))


def code_balanced(counts: DataFrame, layout: SignatureLayout = DEFAULT_LAYOUT) -> DataFrame:
    """feature and bit for counts (feature, n documents): in each class, features by falling count are dealt to the bits to and fro, so the bits'
    document counts even out. The table has a row for each feature of the collection, a number of the order of the alphabet squared."""
    f = F.col("feature")
    ranked = counts.withColumn("first", _range(f, layout, 0)).withColumn("width", _range(f, layout, 1))
    place = F.row_number().over(Window.partitionBy("first").orderBy(F.desc("n"), "feature")) - 1
    lap, at = F.floor(place / F.col("width")), F.pmod(place, F.col("width"))
    fold = F.when(lap % 2 == 0, at).otherwise(F.col("width") - 1 - at)
    return ranked.select("feature", (F.col("first") + fold).cast("int").alias("bit"))


def code_table(features: DataFrame, layout: SignatureLayout = DEFAULT_LAYOUT) -> DataFrame:
    """The layout's code of the features (ord, feature) of a collection."""
    return code_of(features.groupBy("feature").agg(F.count(F.lit(1)).alias("n")), layout)


def code_of(counts: DataFrame, layout: SignatureLayout = DEFAULT_LAYOUT) -> DataFrame:
    """... from counts (feature, n documents)."""
    return code_balanced(counts, layout) if layout.placement == "balanced" else code_hash(counts.select("feature"), layout)


def code_dict(code: DataFrame, most: int = 200_000) -> dict[str, int] | None:
    """The code for tasks to look up, or None where it is too large for that."""
    rows = code.select("feature", "bit").limit(most + 1).collect()
    return dict(map(tuple, rows)) if len(rows) <= most else None


def census(corpus: DataFrame, layout: SignatureLayout = DEFAULT_LAYOUT) -> DataFrame:
    """feature, n, docs: occurrences of each character and pair, and documents with each feature (trigrams have no n), in one pass over the
    bodies that adds up within a task."""
    tri = layout.trigram_bits > 0

    def run(batches):
        def rows(n, docs):
            return pa.RecordBatch.from_pydict({"feature": pa.array(list(docs), pa.string()), "n": pa.array([n[f] for f in docs], pa.int64()), "docs": pa.array(list(docs.values()), pa.int64())})

        n, docs, at, letters = Counter(), Counter(), np.full(0x110000, -1, np.int32), []
        for b in batches:
            bodies = b.column(0).to_pylist()
            if not tri:
                _count_pieces(bodies, at, letters, n, docs)
            for body in bodies if tri else ():
                pairs = list(map(add, body, body[1:]))
                n.update(body)
                n.update(pairs)
                docs.update({*body, *pairs, *map(add, pairs, body[2:])})
            if len(docs) > 500_000:
                yield rows(n, docs)
                n, docs = Counter(), Counter()
        yield rows(n, docs)

    rows = corpus.select("body").mapInArrow(run, "feature string, n bigint, docs bigint")
    return rows.groupBy("feature").agg(F.sum("n").alias("n"), F.sum("docs").alias("docs"))


#: Cells of a table over all pairs or trigrams of an alphabet; and characters and documents that are looked up in it at a time.
CELLS, PIECE, PIECE_DOCS = 16_000_000, 1 << 20, 512


def alphabet(code: dict[str, int]) -> np.ndarray:
    """Code points of the single characters among features, sorted."""
    return np.array(sorted(ord(f) for f in code if len(f) == 1), np.int64)


def _places(points: np.ndarray) -> np.ndarray:
    """Place of each code point in the alphabet."""
    at = np.zeros(0x110000, np.int32)
    at[points] = np.arange(len(points))
    return at


def _lettered(bodies: list[str], at: np.ndarray, grams: int):
    """first, chars and (for n up to grams) the documents and dense numbers of n-grams, of bodies in pieces of bounded size."""
    start = 0
    while start < len(bodies):
        end, held = start, 0
        while end < len(bodies) and end - start < PIECE_DOCS and (end == start or held + len(bodies[end]) <= PIECE):
            held, end = held + len(bodies[end]), end + 1
        part = bodies[start:end]
        chars = at[np.frombuffer("".join(part).encode("utf-32-le", "surrogatepass"), np.uint32)].astype(np.int64)
        doc, size = np.repeat(np.arange(len(part)), [len(x) for x in part]), int(at.max(initial=0)) + 1
        found, number = [(doc, chars)], chars
        for n in range(2, grams + 1):
            number = number[:-1] * size + chars[n - 1 :] if len(chars) >= n else chars[:0]
            inside = doc[: len(number)] == doc[n - 1 :] if len(number) else np.zeros(0, bool)
            found.append((doc[: len(number)][inside], number[inside]))
        yield start, len(part), found
        start = end


def _count_pieces(bodies: list[str], at: np.ndarray, letters: list[str], n: Counter, docs: Counter) -> None:
    """Adds the occurrences (n) and documents (docs) of the characters and pairs of bodies. at, letters: the alphabet met so far, which grows."""
    new = [c for c in sorted(set().union(*bodies)) if at[ord(c)] < 0]
    at[[ord(c) for c in new]] = range(len(letters), len(letters) + len(new))
    letters += new
    size = len(letters)
    for _, count, (ones, twos) in _lettered(bodies, at, 2):
        for (doc, number), cells, name in ((ones, size, letters.__getitem__), (twos, size * size, lambda i: letters[i // size] + letters[i % size])):
            if cells * count <= CELLS:
                found = np.zeros(count * cells, bool)
                found[doc * cells + number] = True
                seen, total = found.reshape(count, cells).sum(0), np.bincount(number, minlength=cells)
                some = np.flatnonzero(total)
                seen, total = seen[some], total[some]
            else:
                some, total = np.unique(number, return_counts=True)
                number = np.searchsorted(some, number)
                seen = np.bincount(np.unique(doc * len(some) + number) % len(some), minlength=len(some)) if len(some) else total
            for i, x, y in zip(some.tolist(), total.tolist(), seen.tolist()):
                f = name(i)
                n[f] += x
                docs[f] += y


def trigrams(corpus: DataFrame, points: np.ndarray) -> DataFrame | None:
    """feature: the distinct trigrams of a corpus over a known alphabet; None where the alphabet is too large for a table of them."""
    n = len(points)
    if n**3 > CELLS:
        return None

    def run(batches):
        at, seen = _places(points), np.zeros(n**3, bool)
        for b in batches:
            for _, _, found in _lettered(b.column(0).to_pylist(), at, 3):
                seen[found[2][1]] = True
        letters = [chr(c) for c in points]
        yield pa.RecordBatch.from_pydict({"feature": pa.array([letters[i // n // n] + letters[i // n % n] + letters[i % n] for i in np.flatnonzero(seen).tolist()], pa.string())})

    return corpus.select("body").mapInArrow(run, "feature string").distinct()


def _signatures(code: dict[str, int], layout: SignatureLayout):
    """A function from bodies to their packed signatures, by tables over the alphabet; None where they would be too large."""
    points, grams = alphabet(code), 3 if layout.trigram_bits > 0 else 2
    if not len(points) or len(points) ** grams > CELLS:
        return None
    at, n, width = _places(points), len(points), layout.bits
    tables = [np.zeros(n**k, np.int32) for k in range(1, grams + 1)]
    for f, bit in code.items():
        number = 0
        for c in f:
            number = number * n + int(at[ord(c)])
        tables[len(f) - 1][number] = bit

    def sign(bodies: list[str]) -> list[bytes]:
        out = []
        for _, docs, found in _lettered(bodies, at, grams):
            bits = np.zeros(docs * width, bool)
            for (doc, number), table in zip(found, tables):
                bits[doc * width + table[number]] = True
            out += [x.tobytes() for x in np.packbits(bits.reshape(docs, width), axis=1, bitorder="little")]
        return out

    return sign


def doc_slices(corpus: DataFrame, code: dict[str, int], layout: SignatureLayout = DEFAULT_LAYOUT) -> DataFrame:
    """slices of a collection from its bodies: one packed signature for each document, and the signatures of a bucket turned into bitmaps."""
    tri, width = layout.trigram_bits > 0, layout.bits

    def sign(batches):
        by_table = _signatures(code, layout)
        for b in batches:
            ords, bodies = b.column(0).to_pylist(), b.column(1).to_pylist()
            out = by_table(bodies) if by_table else []
            for body in bodies if not by_table else ():
                pairs = list(map(add, body, body[1:]))
                bits = np.zeros(width, bool)
                bits[[code[f] for f in {*body, *pairs, *(map(add, pairs, body[2:]) if tri else ())}]] = True
                out.append(np.packbits(bits, bitorder="little").tobytes())
            yield pa.RecordBatch.from_pydict({"bucket": pa.array([(o - 1) // BUCKET + 1 for o in ords], pa.int64()), "at": pa.array([(o - 1) % BUCKET for o in ords], pa.int64()), "sig": pa.array(out, pa.binary())})

    def turn(table: pa.Table) -> pa.Table:
        file = np.zeros((BUCKET, (width + 7) // 8), np.uint8)
        at = np.array(table["at"], np.int64)
        np.bitwise_or.at(file, at, np.frombuffer(b"".join(table["sig"].to_pylist()), np.uint8).reshape(len(at), -1))
        out = []
        for k in range(file.shape[1]):  # eight bits at a time
            cols = np.unpackbits(file[:, k : k + 1], axis=1, bitorder="little")
            for j in np.flatnonzero(cols.any(0)).tolist():
                out.append((8 * k + j, np.packbits(cols[:, j], bitorder="little").tobytes(), int(cols[:, j].sum())))
        bit, bm, n = zip(*out) if out else ((), (), ())
        return pa.table({"bucket": pa.array([table["bucket"][0].as_py()] * len(bit), pa.int64()), "bit": pa.array(bit, pa.int32()), "bm": pa.array(bm, pa.binary()), "n": pa.array(n, pa.int64())})

    rows = corpus.select("ord", "body").mapInArrow(sign, "bucket bigint, at bigint, sig binary")
    return rows.groupBy("bucket").applyInArrow(turn, "bucket bigint, bit int, bm binary, n bigint")


def doc_bits(features: DataFrame, code: DataFrame) -> DataFrame:
    """Distinct ord, bit. The code has a row for each distinct feature: it is broadcast where that is few, as for letters and pairs."""
    return features.join(hinted(code), "feature").select("ord", "bit").distinct()


def packed_signatures(bits: DataFrame, layout: SignatureLayout = DEFAULT_LAYOUT) -> DataFrame:
    """ord and words: the signature as 64-bit words, for the sequential file."""
    word = F.floor(F.col("bit") / 64).cast("int")
    one = F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod("bit", F.lit(64)))
    words = bits.groupBy("ord", word.alias("w")).agg(F.bit_or(one).alias("v"))
    pairs = words.groupBy("ord").agg(F.map_from_entries(F.collect_list(F.struct("w", "v"))).alias("m"))
    return pairs.select("ord", F.transform(F.sequence(F.lit(0), F.lit((layout.bits - 1) // 64)), lambda w: F.coalesce(F.col("m")[w], F.lit(0).cast("bigint"))).alias("words"))


def term_bits(terms: DataFrame, code: DataFrame, layout: SignatureLayout = DEFAULT_LAYOUT) -> DataFrame:
    """term, bit, nbits of the distinct terms. Features that the code lacks are placed by hash."""
    features = terms.select("term").distinct().select("term", F.explode(feature_array("term", layout)).alias("feature"))
    hashed = code_hash(features.select("feature").distinct(), layout).withColumnRenamed("bit", "hashed")
    rows = features.join(hashed, "feature").join(code, "feature", "left").select("term", F.coalesce("bit", "hashed").alias("bit")).distinct()
    return rows.withColumn("nbits", F.count(F.lit(1)).over(Window.partitionBy("term")))


def slices(bits: DataFrame) -> DataFrame:
    """bucket, bit, bm, n: for each bit the bitmap of the documents that have it."""
    rows = bits.groupBy(F.bitmap_bucket_number("ord").alias("bucket"), "bit").agg(F.bitmap_construct_agg(F.bitmap_bit_position("ord")).alias("bm"))
    return rows.select("bucket", "bit", "bm", F.bitmap_count("bm").alias("n"))


def register(old: DataFrame, new: DataFrame) -> DataFrame:
    """Slices after new documents: only the slices of the new are built, and bitmaps are joined by OR."""
    both = bitmaps(old).select("bucket", "bit", "bm").union(bitmaps(new).select("bucket", "bit", "bm")).groupBy("bucket", "bit").agg(F.bitmap_or_agg("bm").alias("bm"))
    return both.select("bucket", "bit", "bm", F.bitmap_count("bm").alias("n"))


def compress(rows: DataFrame) -> DataFrame:
    """bucket, bit, n, payload: each slice Exp-Golomb coded, or as it is where that is shorter (kind)."""
    coded = rows.withColumn("eg", eg_encode("bm"))
    short = F.length("eg") < F.length("bm")
    return coded.select("bucket", "bit", "n", F.when(short, "eg").otherwise("raw").alias("kind"), F.when(short, F.col("eg")).otherwise(F.col("bm")).alias("payload"))


def bitmaps(rows: DataFrame) -> DataFrame:
    """Slices with bm, whether they are stored as bitmaps or coded."""
    return rows if "bm" in rows.columns else decompress(rows)


def decompress(rows: DataFrame) -> DataFrame:
    """bucket, bit, bm, n of coded slices."""
    eg = rows.filter("kind = 'eg'").select("bucket", "bit", eg_decode("payload").alias("bm"), "n")
    return eg.union(rows.filter("kind = 'raw'").select("bucket", "bit", F.col("payload").alias("bm"), "n"))


def probe_bitmaps(slice_rows: DataFrame, wanted: DataFrame) -> DataFrame:
    """bucket, term, bm: documents with all bits of a term. Slices of other bits are pruned in the scan by the list of wanted bits, which a
    batch of requests has few of; the AND stays inside a bucket."""
    some = [r[0] for r in wanted.select("bit").distinct().limit(4097).collect()]
    pruned = slice_rows.filter(F.col("bit").isin(some)) if len(some) <= 4096 else slice_rows
    # only the slices of wanted bits are decoded, each once
    rows = bitmaps(pruned).join(hinted(wanted), "bit").groupBy("bucket", "term", "nbits").agg(F.bitmap_and_agg("bm").alias("bm"), F.count(F.lit(1)).alias("found"))
    return rows.filter("found = nbits").select("bucket", "term", "bm").filter(F.bitmap_count("bm") > 0)


def probe(slice_rows: DataFrame, wanted: DataFrame) -> DataFrame:
    """term, ord of every document that the signature file takes to hold the term (term-at-a-time)."""
    rows = probe_bitmaps(slice_rows, wanted).select("bucket", "term", F.explode(bitmap_positions("bm")).alias("at"))
    return rows.select("term", ((F.col("bucket") - 1) * BUCKET + F.col("at") + 1).alias("ord"))


def probe_rows(bits: DataFrame, wanted: DataFrame) -> DataFrame:
    """The same from row-wise signatures (document-at-a-time)."""
    rows = bits.join(hinted(wanted), "bit").groupBy("term", "nbits", "ord").agg(F.count(F.lit(1)).alias("found"))
    return rows.filter("found = nbits").select("term", "ord")


def probe_packed(signatures: DataFrame, wanted: DataFrame, layout: SignatureLayout = DEFAULT_LAYOUT) -> DataFrame:
    """The same by a scan of packed signatures: (signature AND query) = query, word by word."""
    queries = packed_signatures(wanted.select(F.col("term").alias("ord"), "bit"), layout).select(F.col("ord").alias("term"), F.col("words").alias("want"))
    inside = F.forall(F.zip_with("words", "want", lambda s, q: s.bitwiseAND(q) == q), lambda ok: ok)
    return signatures.join(hinted(queries), inside).select("term", "ord")


def word_doc_bits(words: DataFrame, bits: int = 1024, functions: int = 3) -> DataFrame:
    """Baseline: signatures of words, several hash functions each; distinct ord, bit."""
    forms = words.select((F.col("doc_id") + 1).alias("ord"), "word").distinct()
    return forms.select("ord", F.explode(word_bits("word", bits, functions)).alias("bit")).distinct()


def word_bits(word: str, bits: int = 1024, functions: int = 3) -> Column:
    """Bits of a word: functions read at different places of its digest."""
    digest = F.md5(F.col(word).cast("binary"))
    return F.array(*[F.pmod(F.conv(F.substring(digest, 1 + 8 * h, 8), 16, 10).cast("bigint"), F.lit(bits)).cast("int") for h in range(functions)])


def word_term_bits(terms: DataFrame, bits: int = 1024, functions: int = 3) -> DataFrame:
    rows = terms.select("term").distinct().select("term", F.explode(word_bits("term", bits, functions)).alias("bit")).distinct()
    return rows.withColumn("nbits", F.count(F.lit(1)).over(Window.partitionBy("term")))


def bit_report(bits: DataFrame, n_docs: int, layout_bits: int) -> DataFrame:
    """Balance of a signature file: used bits, mean and spread of documents per bit, density."""
    per = bits.groupBy("bit").agg(F.count(F.lit(1)).alias("n"))
    mean = F.sum("n") / F.lit(layout_bits)
    spread = F.sqrt(F.sum(F.col("n") * F.col("n")) / F.lit(layout_bits) - mean * mean) / mean
    return per.agg(F.count(F.lit(1)).alias("used_bits"), F.round(mean, 6).alias("mean_docs"), F.round(spread, 6).alias("spread"), F.round(mean / F.lit(n_docs), 6).alias("density"))
