"""Harmonic packing of tokenised documents into fixed-length sequences."""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, number_rows, release, slices, spread

END_ID = 1
#: Word forms kept with their ids by each Python worker, during a task and from one task to the next: about 50 bytes each.
CACHED_WORDS, KEPT_WORDS = 500_000, 500_000

# Characters for which lower-casing and splitting by kinds of bytes equal the tokenizer's own steps; other texts take its own path.
_PLAIN = re.compile(r"[\t\n\r\x20-\x7e\xa1-\xa9\xab-\xb1\xb4\xb6-\xb8\xbb\xbf-\xff]*")
# Fixed value: the split pattern of the tokenizer file, for these characters in Latin-1: runs of letters or of other signs, single digits, and
# endings after an apostrophe that no other sign precedes.
_LOWER = bytes(b + 32 if 65 <= b <= 90 or 0xC0 <= b <= 0xDE and b != 0xD7 else b for b in range(256))
_SPACE, _LETTER, _DIGIT, _SIGN = range(4)
_KINDS = bytes(_SPACE if b in b" \t\n\r" else _LETTER if 97 <= b <= 122 or 0xDF <= b and b != 0xF7 else _DIGIT if 48 <= b <= 57 else _SIGN for b in range(256))
_ENDINGS = ("s", "t", "m", "d"), ("re", "ve", "ll")


def _words(text: bytes) -> tuple[np.ndarray, pa.Array]:
    """Where the words of a lower-case plain text begin, and the words."""
    raw, kind = np.frombuffer(text + b"   ", np.uint8), np.frombuffer(text.translate(_KINDS) + bytes(3), np.uint8)  # spaces, to look ahead
    cut = np.empty(len(raw), bool)
    cut[0] = True
    np.not_equal(kind[1:], kind[:-1], out=cut[1:])
    cut |= kind == _DIGIT
    at = np.flatnonzero(raw == ord("'"))
    at = at[cut[at] & (kind[at + 1] == _LETTER)]
    one, two = raw[at + 1], raw[at + 1] * np.uint16(256) + raw[at + 2]
    for n, of, known in ((1, one, _ENDINGS[0]), (2, two, _ENDINGS[1])):
        has = at[np.isin(of, [int.from_bytes(e.encode(), "big") for e in known])]
        cut[has + 1], cut[has + 1 + n] = False, True
    begin = np.flatnonzero(cut)
    sizes, is_word = np.diff(begin, append=len(raw)), kind[begin] != _SPACE
    begin, sizes = begin[is_word], sizes[is_word]
    offsets = np.zeros(len(sizes) + 1, np.int32)
    np.cumsum(sizes, out=offsets[1:])
    return begin, pa.Array.from_buffers(pa.binary(), len(sizes), [None, pa.py_buffer(offsets), pa.py_buffer(raw[kind != _SPACE])])


class WordTokenizer:
    """The ids that the tokenizer gives, as little-endian 32-bit bytes, with each word form's ids kept.

    The tokenizer's ids of a text are those of its words one after the other, so only new word forms need its merges, many in one
    call; the word ends among the ids part them again. Words are cut, looked up and replaced by their ids as columns of many texts at
    once. Texts with other characters than _PLAIN, or with a special token's brackets, are left to the tokenizer whole."""

    _of: dict[str, WordTokenizer] = {}

    def __init__(self, path: str):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.t = Tokenizer.from_file(path)
        vocab = self.t.get_vocab(with_added_tokens=True)
        self.ends = np.zeros(max(vocab.values()) + 1, bool)
        self.ends[[i for w, i in vocab.items() if w.endswith("</w>")]] = True
        self._forget()

    @classmethod
    def of(cls, path: str) -> WordTokenizer:
        return cls._of.get(path) or cls._of.setdefault(path, cls(path))

    def _forget(self) -> None:
        self.known, self.ids = pa.array([], pa.binary()), pa.array([], pa.large_binary())

    def _whole(self, text: str) -> bytes:
        return np.asarray(self.t.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()

    def _learn(self, words: list[str]) -> pa.Array:
        """The ids of new word forms."""
        out: list[bytes] = []
        for k in range(0, len(words), 20_000):
            part = words[k : k + 20_000]
            ids = np.asarray(self.t.encode_batch_fast([" ".join(part)], add_special_tokens=False)[0].ids, dtype="<u4")
            cuts = np.flatnonzero(self.ends[ids]) + 1
            if len(cuts) == len(part) and (not len(cuts) or cuts[-1] == len(ids)):
                raw, at = ids.tobytes(), 0
                for to in (4 * cuts).tolist():
                    out.append(raw[at:to])
                    at = to
            else:
                out += map(self._whole, part)
        return pa.array(out, pa.large_binary())

    def _ids(self, words: pa.Array) -> pa.Array:
        """The ids of words. New forms are kept; where they would be too many, only the forms of these words are."""
        at = pc.index_in(words, value_set=self.known)
        if not at.null_count:
            return self.ids.take(at)
        missing = words.filter(at.is_null())
        new = missing.unique()
        more = self._learn([w.decode("latin-1") for w in new.to_pylist()])
        at = pc.replace_with_mask(at, at.is_null(), pc.add(pc.index_in(missing, value_set=new), pa.scalar(len(self.known), pa.int32())))
        forms, ids = pa.concat_arrays([self.known, new]), pa.concat_arrays([self.ids, more])
        kept = at.unique() if len(forms) > CACHED_WORDS else None
        self.known, self.ids = (forms, ids) if kept is None else (forms.take(kept), ids.take(kept)) if len(kept) <= CACHED_WORDS else (new[:0], more[:0])
        return ids.take(at)

    def rest(self) -> None:
        """After a task: an idle worker keeps a bounded number of word forms, for it stays while stages without it run."""
        if len(self.known) > KEPT_WORDS:
            self._forget()
        release()

    def encode(self, texts: list[str]) -> list[bytes]:
        out: list = [None if _PLAIN.fullmatch(t) and "<|" not in t else self._whole(t) for t in texts]
        plain = [t.encode("latin-1").translate(_LOWER) for t, x in zip(texts, out, strict=True) if x is None]
        if not plain:
            return out
        begin, words = _words(b" ".join(plain))
        ids = self._ids(words)
        offsets, raw = np.frombuffer(ids.buffers()[1], np.int64)[ids.offset : ids.offset + len(ids) + 1], memoryview(ids.buffers()[2] or b"")
        ends = np.cumsum([len(t) + 1 for t in plain])
        cuts = offsets[np.searchsorted(begin, np.append(0, ends))].tolist()
        parts = iter(zip(cuts, cuts[1:], strict=False))
        return [bytes(raw[slice(*next(parts))]) if x is None else x for x in out]


#: Rests of this length or less are not binned: a class of them would hold more than CLASSES documents a bin.
CLASSES = 31
#: A row's pick is one of so many values; rows under a threshold fill gaps. Never are more than half of the tokens needed for that.
PICKS = 1 << 12
#: Tokens of the line of gaps that one task cuts.
LINE = 1 << 22


def tokens(docs: DataFrame, tokenizer: str, capacity: int = 2048, with_ids: bool = False) -> DataFrame:
    """Pieces that every row of docs (doc_id, text) has whatever is packed with it: whole capacities, and the rest.

    Columns doc_id, start, length, ids_crc32, doc_tokens, pick and ids: the ids of rests that may be cut (those with a pick in the lower half,
    and short ones), little-endian in 32 bits; with_ids: of all."""
    fields = [(c, pa.int64()) for c in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "pick")] + [("ids", pa.binary())]
    schema = pa.schema(fields)

    def tokenise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        end = np.array([END_ID], "<u4").tobytes()
        coder = WordTokenizer.of(tokenizer)
        for b in batches:
            for i, j in slices(b, 1, most_rows=2048):
                ids_of = b.column(0).slice(i, j - i).to_pylist()
                texts = [x or "" for x in b.column(1).slice(i, j - i).to_pylist()]
                rows: list[tuple] = []
                for doc_id, ids in zip(ids_of, coder.encode(texts), strict=True):
                    ids += end
                    n = len(ids) // 4
                    for start in range(0, n, capacity):
                        own = ids[4 * start : 4 * (start + capacity)]
                        crc, length = zlib.crc32(own), len(own) // 4
                        pick = zlib.crc32(b"%d %d" % (doc_id or 0, crc)) % PICKS
                        cut = length < capacity and (pick < PICKS // 2 or length * (CLASSES + 1) <= capacity)
                        rows.append((doc_id, start, length, crc, n, pick, own if cut or with_ids else None))
                yield pa.RecordBatch.from_arrays([pa.array(c, f[1]) for c, f in zip(zip(*rows, strict=True), fields, strict=True)], schema=schema)
        coder.rest()

    kinds = "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, pick bigint, ids binary"
    return spread(docs.select(F.col("doc_id").cast("bigint"), "text")).mapInArrow(tokenise, kinds)


def _threshold(rows: DataFrame, capacity: int) -> int:
    """The least pick under which rests hold as many ids as the bins of all others lack."""
    lack = F.when(F.col("small"), 0).otherwise(F.lit(capacity) / F.col("class") - F.col("length"))
    own = rows.groupBy("pick").agg(F.sum(F.when(F.col("small"), 0).otherwise(F.col("rest"))).alias("ids"), F.sum(lack).alias("lack"), F.sum(F.when(F.col("small"), F.col("rest")).otherwise(0)).alias("small"))
    sums = {r["pick"]: r for r in own.collect()}  # a row for each pick
    lack = sum(r["lack"] for r in sums.values()) + capacity * CLASSES  # and each class may end in a bin that is not full
    held = sum(r["small"] for r in sums.values())
    for pick in range(PICKS // 2):
        if held >= lack:
            return pick
        if pick in sums:
            held, lack = held + sums[pick]["ids"], lack - sums[pick]["lack"]
    return PICKS // 2


def pack(docs: DataFrame, tokenizer: str, capacity: int = 2048, with_ids: bool = False) -> DataFrame:
    """All docs (doc_id, text) as pieces in sequences of at most `capacity` ids.

    A document's whole capacities are sequences of their own. Its rest is of class m where m such rests, but not m + 1, surely fit a
    sequence: lengths over capacity / (m + 1), up to capacity / m. A bin of a class takes m rests, counted off by their global number in the
    class; so each worker fills its bins alone, no bin depends on the fit of another, and these documents are not cut. What bins then lack,
    a quarter of the ids or so, is filled by cutting others: the short rests (beyond CLASSES) and rests drawn by a hash, as many as the lack
    asks for. Gaps and these rests are laid on one line, each by the sum of sizes before it, and every stretch of the line that is in one gap
    and one rest is a piece. What is left of the rests makes sequences of its own, the last of them as powers of two, so hardly any padding
    remains. A null text is empty, and an empty text has the closing id alone; null ids and repeated rows keep pieces of their own;
    an empty table gives no rows. capacity: a power of two."""
    spark = docs.sparkSession
    scratch = Scratch(spark, "packing")
    rows = scratch.save(tokens(docs, tokenizer, capacity, with_ids).withColumn("row", F.monotonically_increasing_id()), "tokens")
    rows = rows.withColumn("rest", F.when(F.col("length") < capacity, F.col("length")).otherwise(0)).withColumn("class", F.floor(F.lit(capacity) / F.col("length")).cast("int"))
    rows = rows.withColumn("small", F.col("length") * (CLASSES + 1) <= capacity)
    fills = F.col("small") | ((F.col("length") < capacity) & (F.col("pick") < _threshold(rows, capacity)))
    counts = {r["class"]: r["n"] for r in rows.filter(~fills).groupBy("class").agg(F.count(F.lit(1)).alias("n")).collect()}  # CLASSES rows at most
    first, table = 0, []
    for m, n in sorted(counts.items()):
        table.append((m, first))
        first += -(-n // m)
    classes = F.broadcast(spark.createDataFrame(table, "class int, first_sequence bigint"))
    key, order = F.struct("doc_id", "start", "ids_crc32", "row"), [F.col(c) for c in ("doc_id", "start", "ids_crc32", "row")]
    kept = ["doc_id", "start", "length", "ids_crc32", "doc_tokens"] + ["ids"] * with_ids
    whole = number_rows(rows.filter(~fills).select(*kept, "row", "class"), key, order, "number", ["class"], sum(counts.values()) // 16)
    whole = whole.join(classes, "class").withColumn("sequence_id", F.col("first_sequence") + F.floor(F.col("number") / F.col("class")))
    bin_ = Window.partitionBy("sequence_id").orderBy("number")
    before = F.coalesce(F.sum("length").over(bin_.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0).cast("bigint"))
    whole = scratch.save(whole.withColumn("offset", before).select(*kept, "sequence_id", "offset"), "whole")
    gaps = whole.groupBy("sequence_id").agg(F.sum("length").alias("offset")).withColumn("size", F.lit(capacity) - F.col("offset")).filter("size > 0")
    gaps = scratch.save(number_rows(gaps, F.col("sequence_id"), [F.col("sequence_id")], "at", rows=first, weight=F.col("size")), "gaps")
    cut = rows.filter(fills).select("row", "length")
    cut = scratch.save(number_rows(cut, F.col("row"), [F.col("row")], "at", rows=sum(counts.values()), weight=F.col("length")), "cut")
    lack, held = (df.agg(F.coalesce(F.sum(c), F.lit(0))).first()[0] for df, c in ((gaps, "size"), (cut, "length")))
    over = max(0, held - lack)
    more = spark.range(over // capacity).select((F.col("id") + first).alias("sequence_id"), F.lit(0).cast("bigint").alias("offset"), F.lit(capacity).cast("bigint").alias("size"), (F.col("id") * capacity + lack).alias("at"))
    last, at = [], lack + over // capacity * capacity
    for bit in range(capacity.bit_length() - 1):
        if over % capacity >> bit & 1:
            last.append((first + over // capacity + len(last), 0, 1 << bit, at))
            at += 1 << bit
    gaps = gaps.select("sequence_id", "offset", "size", "at").union(more).union(spark.createDataFrame(last, "sequence_id bigint, offset bigint, size bigint, at bigint"))
    pieces = _overlaps(gaps, cut, held).join(rows.filter(fills).select("row", "doc_id", F.col("start").alias("from"), "doc_tokens", "ids"), "row")
    own = F.substring(F.col("ids"), (F.col("skip") * 4 + 1).cast("int"), (F.col("length") * 4).cast("int"))
    pieces = pieces.withColumn("ids", own).withColumn("start", F.col("from") + F.col("skip")).withColumn("ids_crc32", F.crc32("ids"))
    return whole.unionByName(pieces.select(*kept, "sequence_id", "offset"))


def _overlaps(gaps: DataFrame, cut: DataFrame, held: int) -> DataFrame:
    """row, skip (ids of the row before), length, sequence_id and offset of each stretch of the line that lies in one gap (sequence_id, offset, size,
    at) and one rest (row, length, at).

    Either kind covers the line without overlaps, so where both kinds' beginnings are sorted, the last of each says what a stretch belongs
    to. The line is cut into parts of LINE; what reaches into a part begins there once more, so parts are done alone."""
    def parts(df: DataFrame, size: str, shift: str) -> DataFrame:
        end = F.least(F.col("at") + F.col(size), F.lit(held))
        df = df.filter(F.col("at") < held).withColumn("part", F.explode(F.sequence(F.floor(F.col("at") / LINE), F.floor((end - 1) / LINE))))
        place = F.greatest(F.col("at"), F.col("part") * LINE)
        return df.withColumn(shift, F.col(shift) + place - F.col("at")).withColumn("at", place)

    no = F.lit(None).cast("struct<id:bigint,skip:bigint,at:bigint>")
    g = parts(gaps, "size", "offset").select("part", "at", F.struct(F.col("sequence_id").alias("id"), F.col("offset").alias("skip"), "at").alias("gap"), no.alias("rest"))
    r = parts(cut.withColumn("skip", F.lit(0).cast("bigint")), "length", "skip").select("part", "at", no.alias("gap"), F.struct(F.col("row").alias("id"), "skip", "at").alias("rest"))
    line = Window.partitionBy("part").orderBy("at", F.col("gap").isNull())
    last = lambda c: F.last(c, ignorenulls=True).over(line.rowsBetween(Window.unboundedPreceding, 0))
    to = F.coalesce(F.lead("at").over(line), F.least((F.col("part") + 1) * LINE, F.lit(held)))
    rows = g.union(r).select("at", to.alias("to"), last("gap").alias("gap"), last("rest").alias("rest")).filter("to > at AND gap IS NOT NULL AND rest IS NOT NULL")
    return rows.select(F.col("rest.id").alias("row"), (F.col("rest.skip") + F.col("at") - F.col("rest.at")).alias("skip"), (F.col("to") - F.col("at")).alias("length"), F.col("gap.id").alias("sequence_id"), (F.col("gap.skip") + F.col("at") - F.col("gap.at")).alias("offset"))
