"""Blocks of documents: hits and frequencies of a batch's terms as arrays, and all requests evaluated over them at once.

A row for each (term, document) or (request, document) is far more than the texts themselves. Here a document keeps one bit for each term of
the batch and the frequencies of its hits; sums, places and stop steps of all requests are computed where a block lies, and what leaves it
are counts, heads of rankings, or the rows that a caller asks for. Terms and weights of a batch go to every task; a batch of more than
MOST_TERMS terms, MOST_PAIRS weights or MOST_COUNTS different bounds keeps the row-wise operators."""

from __future__ import annotations

import hashlib
from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import cached_property
from itertools import islice
from operator import add

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.chars import letter_table
from ..plans.lineage import cut, hinted
from ..plans.params import SearchParams
from . import signature

MOST_TERMS, MOST_PAIRS, MOST_COUNTS = 20_000, 100_000, 4_000_000
NANO = 1_000_000_000.0
#: Words of a collection whose weights go to every task; the rest are joined.
MOST_WORDS = 200_000
#: Cells of a table over the first letters of terms.
CELLS = 1 << 21
#: Documents of a stored row, and of a block at most.
ROW, BLOCK = 1024, 8192
DOCS = "block bigint, ord bigint, len bigint, mask binary, tfs binary"
ROWS = "block bigint, ords binary, lens binary, mask binary, tfs binary"


@dataclass(frozen=True)
class TermFile:
    """rows: block, ords, lens, mask (a bit for each term) and tfs of the hits, of up to ROW documents each; terms: in the order of the bits."""

    rows: DataFrame
    terms: list[str]

    def counts(self) -> DataFrame:
        """term, df (hits), n_true (hits that occur)."""
        terms = self.terms

        def run(batches):
            df, true = np.zeros(len(terms), np.int64), np.zeros(len(terms), np.int64)
            for _, _, _, hit, tf in _stored(batches, len(terms)):
                df += hit.sum(0)
                true += (tf > 0).sum(0)
            some = np.flatnonzero(df)
            yield pa.RecordBatch.from_pydict({"i": pa.array(some, pa.int64()), "df": pa.array(df[some]), "n_true": pa.array(true[some])})

        sums = self.rows.mapInArrow(run, "i bigint, df bigint, n_true bigint").groupBy("i").agg(F.sum("df").alias("df"), F.sum("n_true").alias("n_true"))
        return _named(sums, "i", "term", terms, "string").select("term", "df", "n_true")


def _named(df: DataFrame, index: str, name: str, values: list, kind: str) -> DataFrame:
    names = df.sparkSession.createDataFrame(list(enumerate(values)), f"{index} bigint, {name} {kind}")
    return df.join(F.broadcast(names), index).drop(index)


# ---- making the files ----


def term_list(terms: DataFrame) -> list[str] | None:
    """The distinct terms, or None where they are too many to go to every task."""
    found = [r[0] for r in terms.select("term").distinct().limit(MOST_TERMS + 1).collect()]
    return sorted(found) if len(found) <= MOST_TERMS else None


def _span(n_terms: int) -> int:
    span = BLOCK
    while span > 256 and span * n_terms > BLOCK * 1000:
        span //= 2
    return span


def _batches(docs: Iterator[tuple], names: str = DOCS) -> Iterator[pa.RecordBatch]:
    """Record batches of tuples under a schema of bigint and binary columns."""
    fields = [x.split() for x in names.split(", ")]
    schema = pa.schema([(n, pa.binary() if t == "binary" else pa.int64()) for n, t in fields])
    held = []
    for d in docs:
        held.append(d)
        if len(held) >= 2048:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held), schema)], schema=schema)
            held = []
    if held:
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held), schema)], schema=schema)


def _packed(docs: DataFrame, terms: list[str]) -> TermFile:
    """The written file of documents under DOCS."""
    n = len(terms)

    def pack(table: pa.Table) -> pa.Table:
        table = table.sort_by("ord")
        out = []
        for at in range(0, len(table), ROW):
            t = table.slice(at, ROW)
            masks, tfs = t["mask"].to_pylist(), t["tfs"].to_pylist()
            bits = np.unpackbits(np.frombuffer(b"".join(masks), np.uint8).reshape(len(t), -1), axis=1, bitorder="little").sum(1)
            arrays = [np.frombuffer(x, "<u2" if len(x) == 2 * b else "<u4") for x, b in zip(tfs, bits.tolist())]
            kind = "<u2" if all(a.itemsize == 2 for a in arrays) else "<u4"
            out.append((t["block"][0].as_py(), np.array(t["ord"], np.int64).tobytes(), np.array(t["len"], np.int64).tobytes(), b"".join(masks), np.concatenate(arrays).astype(kind).tobytes()))
        return pa.Table.from_batches(list(_batches(iter(out), ROWS)))

    return TermFile(cut(docs.groupBy("block").applyInArrow(pack, ROWS), "blocks"), terms) if n else TermFile(docs.sparkSession.createDataFrame([], ROWS), terms)


def _stored(batches, n_terms: int, group: Callable | None = None):
    """block, ords, lens, hit, tf of the stored rows, in pieces that fit the memory of a task whatever the number of terms."""
    width, step = (n_terms + 7) // 8, max(16, 4_000_000 // max(n_terms, 1))
    for batch in batches:
        for block, ords, lens, mask, tfs in zip(*(batch.column(i).to_pylist() for i in range(5))):
            ords, lens = np.frombuffer(ords, np.int64), np.frombuffer(lens, np.int64)
            packed = np.frombuffer(mask, np.uint8).reshape(len(ords), width)
            total, at = int(np.bitwise_count(packed).sum()), 0
            tfs = np.frombuffer(tfs, "<u2" if len(tfs) == 2 * total else "<u4")
            for i in range(0, len(ords), step):
                hit = np.unpackbits(packed[i : i + step], axis=1, bitorder="little")[:, :n_terms].astype(bool)
                tf, m = np.zeros(hit.shape, np.int64), int(hit.sum())
                tf[hit] = tfs[at : at + m]
                at += m
                yield block, ords[i : i + step], lens[i : i + step], hit, tf


def _masks(bitmaps: DataFrame, terms: list[str]) -> DataFrame:
    """ord, mask of the documents that any term hits, from bitmaps (bucket, term, bm)."""
    place, n = {t: i for i, t in enumerate(terms)}, len(terms)

    def turn(table: pa.Table) -> pa.Table:
        bucket, rows = table["bucket"][0].as_py(), np.zeros((n, signature.BUCKET // 8), np.uint8)
        for t, bm in zip(table["term"].to_pylist(), table["bm"].to_pylist()):
            rows[place[t], : len(bm)] = np.frombuffer(bm, np.uint8)
        out = []
        for at in range(0, rows.shape[1], ROW // 8):
            hit = np.unpackbits(rows[:, at : at + ROW // 8], axis=1, bitorder="little").T
            some, masks = np.flatnonzero(hit.any(1)), np.packbits(hit, axis=1, bitorder="little")
            first = (bucket - 1) * signature.BUCKET + at * 8 + 1
            out += [(first + i, masks[i].tobytes()) for i in some.tolist()]
        return pa.Table.from_batches(list(_batches(iter(out), "ord bigint, mask binary")), pa.schema([("ord", pa.int64()), ("mask", pa.binary())]))

    return bitmaps.groupBy("bucket").applyInArrow(turn, "ord bigint, mask binary")


def signature_file(slices: DataFrame, wanted: DataFrame, corpus: DataFrame, terms: list[str], tf_mode: str = "substring") -> TermFile:
    """Terms looked up in the signature file; each body that any of them hits is read once and its hits are counted in it. Mode token
    counts words of the spaced view."""
    masks = cut(_masks(signature.probe_bitmaps(slices, wanted), terms))
    token, n, span = tf_mode == "token", len(terms), _span(len(terms))
    body, letter = (F.lower("spaced"), letter_table(corpus.sparkSession)) if token else (F.col("body"), None)

    def count(batches):
        seen, step = _counting(terms, letter), max(16, 4_000_000 // max(n, 1))

        def docs():
            for b in batches:
                for at in range(0, b.num_rows, step):
                    ords, bodies, lens, masks = (c.to_pylist() for c in b.slice(at, step).columns)
                    hit = np.unpackbits(np.frombuffer(b"".join(masks), np.uint8).reshape(len(masks), -1), axis=1, bitorder="little")[:, :n].astype(bool)
                    tf, ends = seen(bodies, hit)[hit], hit.sum(1).cumsum()
                    for ord_, length, mask, own in zip(ords, lens, masks, np.split(tf, ends[:-1])):
                        yield (ord_ - 1) // span, ord_, length, mask, own.astype("<u2" if own.max() < 65536 else "<u4").tobytes()

        return _batches(docs())

    rows = corpus.select("ord", body.alias("body"), F.col("len").cast("bigint").alias("len")).join(hinted(masks), "ord")
    return _packed(rows.select("ord", "body", "len", "mask").mapInArrow(count, DOCS), terms)


def _counting(terms: list[str], letter: np.ndarray | None = None) -> Callable[[list[str], np.ndarray], np.ndarray]:
    """A function from texts and hits to the occurrences of each term in them, one after the other as in str.count; letter (packed bits by
    code point): of whole runs of letters alone. Frequencies of terms that do not hit may be left out. All terms are looked for at once: a
    term is a number in the base of their letters, and so is what stands at each place."""
    whole = letter is not None
    inside = np.unpackbits(letter).astype(bool) if whole else None
    n, letters = len(terms), sorted({ord(c) for t in terms for c in t})
    size, at = len(letters) + 1, np.zeros(0x110000, np.int64)  # 0: a letter of no term
    at[letters] = np.arange(1, size)
    most = next(k for k in range(1, 64) if size ** (k + 1) >= 1 << 62)
    near = next(k for k in range(1, 64) if k == most or size ** (k + 1) > CELLS)  # so many letters have a table of their own
    by_length: dict[int, list[tuple[int, int]]] = {}
    for i, t in enumerate(terms):
        number = 0
        for c in t[:most]:
            number = number * size + int(at[ord(c)])
        by_length.setdefault(len(t), []).append((number, i))
    odd = [i for k, found in by_length.items() if k > most or not k for _, i in found]  # too long for a number
    odd_lens, odd_place = sorted({len(terms[i]) for i in odd} - {0}), {terms[i]: i for i in odd}
    known = {k: tuple(np.array(x, np.int64) for x in zip(*sorted(found))) for k, found in by_length.items() if 0 < k <= most}
    overlaps = np.array([any(t.endswith(t[:j]) for j in range(1, len(t))) for t in terms], bool)
    tables, begins = {}, np.zeros(size**near, bool)
    for k, (numbers, which) in known.items() if not whole else ():
        if k <= near:
            tables[k] = np.full(size**k, -1, np.int32)
            tables[k][numbers] = which
        else:
            begins[numbers // size ** (k - near)] = True

    def looked_up(chars: np.ndarray, places: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        """Places at which a term of k letters stands, and the terms."""
        numbers, which = known[k]
        found = np.zeros(len(places), np.int64)
        for j in range(k):
            found = found * size + chars[places + j]
        i = np.minimum(np.searchsorted(numbers, found), len(numbers) - 1)
        same = numbers[i] == found
        return places[same], which[i[same]]

    def everywhere(chars: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        number = chars
        for k in range(1, near + 1):
            number = chars if k == 1 else number[:-1] * size + chars[k - 1 :]
            if k in tables:
                term = tables[k][number]
                places = np.flatnonzero(term >= 0)
                yield k, places, term[places].astype(np.int64)
        far = np.flatnonzero(begins[number])
        for k in known:
            if k > near:
                yield k, *looked_up(chars, far[far + k <= len(chars)], k)

    def apart(text: str, chars: np.ndarray, blank: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        gaps = np.flatnonzero(blank)
        lens = np.diff(gaps) - 1
        for k in known:
            yield k, *looked_up(chars, gaps[:-1][lens == k] + 1, k)
        for k in odd_lens:
            found = [(at, odd_place[text[at : at + k]]) for at in (gaps[:-1][lens == k] + 1).tolist() if text[at : at + k] in odd_place]
            yield k, *np.array(found, np.int64).reshape(-1, 2).T

    def count(texts: list[str], hit: np.ndarray) -> np.ndarray:
        out, first = np.zeros((len(texts), n), np.int64), 0
        while first < len(texts):
            end, held = first, 0
            while end < len(texts) and (end == first or held + len(texts[end]) <= signature.PIECE):
                held, end = held + len(texts[end]), end + 1
            part = texts[first:end]
            text = f" {' '.join(part)} "
            points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
            doc, chars = np.repeat(np.arange(len(part)), [len(x) + 1 for x in part]), at[points]
            chars[np.cumsum([0, *(len(x) + 1 for x in part)])] = 0  # no term goes on from text to text
            again, cells = set(), [np.zeros(0, np.int64)]
            for k, places, term in apart(text, chars, ~inside[points]) if whole else everywhere(chars):
                own = doc[places - 1]  # a blank stands before the first text
                cells.append(own * n + term)
                if k > 1 and not whole:
                    some = np.flatnonzero(overlaps[term])
                    some = some[np.argsort(term[some], kind="stable")]
                    near_ = some[1:][(term[some][1:] == term[some][:-1]) & (np.diff(places[some]) < k)]
                    again |= set(zip((first + own[near_]).tolist(), term[near_].tolist()))
            out[first:end] = np.bincount(np.concatenate(cells), minlength=len(part) * n).reshape(len(part), n)
            for d, i in again:
                out[d, i] = texts[d].count(terms[i])
            first = end
        for i in odd if not whole else ():
            for d in np.flatnonzero(hit[:, i]).tolist():
                out[d, i] = texts[d].count(terms[i])
        return out

    return count


def _bit_lists(wanted: DataFrame, terms: list[str]) -> np.ndarray:
    """Bits of each term as one row of an array; shorter ones repeat their first."""
    lists: dict[str, list[int]] = {t: [] for t in terms}
    for t, bit in wanted.select("term", "bit").collect():
        lists[t].append(bit)
    most = max(map(len, lists.values()), default=1)
    return np.array([x + [x[0]] * (most - len(x)) for x in (lists[t] for t in terms)], np.int64)


def _inside(file: np.ndarray, lists: np.ndarray) -> np.ndarray:
    """For each signature (a row of bits) and term: whether it holds all bits of the term."""
    hit = file[:, lists[:, 0]]
    for j in range(1, lists.shape[1]):
        hit &= file[:, lists[:, j]]
    return hit


def _word_bits(word: str, bits: int, functions: int = 3) -> list[int]:
    digest = hashlib.md5(word.encode()).hexdigest()
    return [int(digest[8 * h : 8 * h + 8], 16) % bits for h in range(functions)]


def _word_counts(batch: pa.RecordBatch, docs: int):
    """ords, lens, the distinct words, and the document, word and count of each document's distinct words, of up to so many documents of a
    batch of ord, words, len at a time."""
    ords, lens, words = np.array(batch.column(0), np.int64), np.array(batch.column(2), np.int64), batch.column(1)
    sizes = np.array(pc.fill_null(pc.list_value_length(words), 0), np.int64)
    ends, at = sizes.cumsum(), 0
    while at < len(ords):
        upto = np.searchsorted(ends, ends[at] - sizes[at] + signature.PIECE, "right")
        end = int(max(at + 1, min(upto, at + docs)))
        coded = words.slice(at, end - at).flatten().dictionary_encode()
        forms = coded.dictionary.to_pylist()
        cell = np.repeat(np.arange(end - at), sizes[at:end]) * len(forms) + np.array(coded.indices, np.int64)
        cell, count = np.unique(cell, return_counts=True)
        doc, form = np.divmod(cell, max(len(forms), 1))
        yield ords[at:end], lens[at:end], forms, doc, form, count
        at = end


def _add_words(seen: Counter, forms: list[str], form: np.ndarray) -> None:
    for w, df in zip(forms, np.bincount(form, minlength=len(forms)).tolist()):
        seen[w] += df


def _step(n: int) -> int:
    return min(4096, max(16, 4_000_000 // max(n, 1)))


def _found(ords: np.ndarray, lens: np.ndarray, hit: np.ndarray, tf: np.ndarray, span: int) -> Iterator[tuple]:
    """Rows under DOCS of the documents that any term hits."""
    some = np.flatnonzero(hit.any(1))
    masks = np.packbits(hit, axis=1, bitorder="little")
    for i in some.tolist():
        own = tf[i, hit[i]]
        yield int(ords[i] - 1) // span, int(ords[i]), int(lens[i]), masks[i].tobytes(), own.astype("<u2" if own.max() < 65536 else "<u4").tobytes()


def word_file(words: DataFrame, wanted: DataFrame, terms: list[str], kind: str, levels: int = 4, bits: int = 1024) -> TermFile:
    return word_files(words, wanted, terms, [kind], levels, bits)[0][kind]


def word_files(words: DataFrame, wanted: DataFrame, terms: list[str], kinds: list[str], levels: int = 4, bits: int = 1024, census: bool = False) -> tuple[dict[str, TermFile], DataFrame | None]:
    """From ord, words, len of separated text, in one pass; with a census, also term, df of all words. Kind `exact`: an inverted file, words as they are. `described`: hits of the
    documents' word signatures, frequencies from the words. `leveled`: a word signature for each frequency up to `levels`, tf is the highest
    that hits."""
    place, span, n = {t: i for i, t in enumerate(terms)}, _span(len(terms)), len(terms)
    lists = None if kinds == ["exact"] else _bit_lists(wanted, terms)

    def run(batches):
        known: dict[str, list[int]] = {}

        def look(w: str) -> list[int]:
            if w not in known:
                if len(known) > 500_000:
                    known.clear()
                known[w] = _word_bits(w, bits)
            return known[w]

        def docs():
            seen: Counter = Counter()
            for b in batches:
                for ords, lens, forms, doc, form, count in _word_counts(b, _step(max(n, bits))):
                    if census:
                        _add_words(seen, forms, form)
                        if len(seen) > 500_000:
                            yield from ((len(kinds), 0, df, 0, w.encode(), b"") for w, df in seen.items())
                            seen.clear()
                    at = np.array([place.get(w, -1) for w in forms], np.int64)[form]
                    tf, some = np.zeros((len(ords), n), np.int64), at >= 0
                    tf[doc[some], at[some]] = count[some]
                    hits = []
                    if lists is not None:
                        slots = np.array([look(w) for w in forms], np.int64).reshape(len(forms), -1)[form]
                        file = np.zeros((len(ords), bits), bool)
                        for level in range(levels if "leveled" in kinds else 1, 0, -1):  # a level holds what those over it hold
                            own = count == level if level < levels and "leveled" in kinds else count >= level
                            file[doc[own, None], slots[own]] = True
                            hits.append(_inside(file, lists))
                    for i, kind in enumerate(kinds):
                        hit = tf > 0 if kind == "exact" else hits[-1]
                        for row in _found(ords, lens, hit, np.sum(hits, axis=0, dtype=np.int64) if kind == "leveled" else tf, span):
                            yield i, *row
            yield from ((len(kinds), 0, df, 0, w.encode(), b"") for w, df in seen.items())

        return _batches(docs(), "kind bigint, " + DOCS)

    rows = words.select("ord", "words", "len").mapInArrow(run, "kind bigint, " + DOCS)
    rows = cut(rows) if len(kinds) + census > 1 else rows
    words_ = rows.filter(F.col("kind") == len(kinds)).groupBy(F.col("mask").cast("string").alias("term")).agg(F.sum("ord").alias("df")) if census else None
    return {kind: _packed(rows.filter(F.col("kind") == i).drop("kind"), terms) for i, kind in enumerate(kinds)}, words_


def block_file(corpus: DataFrame, code: dict[str, int], wanted: DataFrame, terms: list[str], size: int, bits: int) -> TermFile:
    """tf: how many logical blocks of so many characters the signature file takes to hold a term. The code is that of characters and pairs.

    The signatures of many blocks are turned, so that a term's bits are ANDed for eight blocks at once."""
    lists, span, n = _bit_lists(wanted, terms), _span(len(terms)), len(terms)
    layout = signature.DEFAULT_LAYOUT

    def run(batches):
        by_table = signature._signatures(code, layout) if bits == layout.bits else None

        def signed(parts: list[str]) -> np.ndarray:
            if by_table:
                return np.unpackbits(np.frombuffer(b"".join(by_table(parts)), np.uint8).reshape(len(parts), -1), axis=1, bitorder="little")
            file = np.zeros((len(parts), bits), np.uint8)
            for i, x in enumerate(parts):
                file[i, [code[f] for f in {*x, *map(add, x, x[1:])} if f in code]] = 1
            return file

        def looked_up(held: list[tuple[int, str, int]]) -> Iterator[tuple]:
            tf = np.zeros((len(held), n), np.int64)
            parts = ((d, body[k : k + size]) for d, (_, body, _) in enumerate(held) for k in range(0, len(body), size))
            while some := list(islice(parts, _step(n))):
                doc = np.array([d for d, _ in some], np.int64)
                turned = np.packbits(np.ascontiguousarray(signed([x for _, x in some]).T), axis=1, bitorder="little")
                hit = turned[lists[:, 0]]
                for j in range(1, lists.shape[1]):
                    hit &= turned[lists[:, j]]
                firsts = np.flatnonzero(np.diff(doc, prepend=-1))
                hit = np.unpackbits(hit, axis=1, bitorder="little")[:, : len(some)]
                tf[doc[firsts]] += np.add.reduceat(hit, firsts, axis=1, dtype=np.int64).T
            ords, _, lens = zip(*held)
            yield from _found(np.array(ords, np.int64), np.array(lens, np.int64), tf > 0, tf, span)

        def docs():
            for b in batches:
                held, many = [], 0
                for doc in zip(*(b.column(i).to_pylist() for i in range(3))):
                    held.append(doc)
                    many += len(doc[1]) // size + 1
                    if many >= _step(n):
                        yield from looked_up(held)
                        held, many = [], 0
                if held:
                    yield from looked_up(held)

        return _batches(docs())

    return _packed(corpus.filter("len > 0").select("ord", "body", F.col("len").cast("bigint").alias("len")).mapInArrow(run, DOCS), terms)


# ---- vectors of words ----


def word_census(words: DataFrame) -> DataFrame:
    """term, df of all words, from ord, words, len; a task adds up its own."""

    def run(batches):
        def rows():
            return pa.RecordBatch.from_pydict({"term": pa.array(list(seen), pa.string()), "df": pa.array(list(seen.values()), pa.int64())})

        seen: Counter = Counter()
        for b in batches:
            for _, _, forms, _, form, _ in _word_counts(b, 4096):
                _add_words(seen, forms, form)
            if len(seen) > 500_000:
                yield rows()
                seen.clear()
        yield rows()

    return words.select("ord", "words", F.lit(0).cast("bigint").alias("len")).mapInArrow(run, "term string, df bigint").groupBy("term").agg(F.sum("df").alias("df"))


def _nine(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """x of no negative numbers, rounded to nine digits: whole numbers, and whole numbers of 1e-9."""
    whole = np.floor(x)
    return whole, np.floor((x - whole) * NANO + 0.5)


def _summed(at: np.ndarray, x: np.ndarray, n: int) -> np.ndarray:
    """Sums of x, each rounded to nine digits, by place; whole numbers add up alike in any order."""
    return _joined(*(np.bincount(at, part, n) for part in _nine(x)))


def _joined(whole: np.ndarray, rest: np.ndarray) -> np.ndarray:
    total = whole * NANO + rest
    return np.where(total < 1 << 53, total / NANO, whole + rest / NANO)


def word_norms(words: DataFrame, weights: DataFrame) -> DataFrame:
    """ord, whole, rest: the squared length of each document's tf * idf vector, as whole numbers and whole numbers of 1e-9 to be added. words:
    ord, words, len; weights (a written table): term, df, idf of all words.

    The weights of the MOST_WORDS words in most documents go to every task. Only the others, which stand in few documents, are joined."""
    least, held = 1, 0
    for df, n in sorted(map(tuple, weights.groupBy("df").agg(F.count(F.lit(1)).alias("n")).collect()), reverse=True):
        held += n
        if held > MOST_WORDS:
            least = df + 1
            break
    known = weights.filter(F.col("df") >= least).select("term", "idf").toArrow()
    idf = dict(zip(known["term"].to_pylist(), known["idf"].to_pylist()))
    names = ["ord", "term", "tf", "whole", "rest"]

    def run(batches):
        for b in batches:
            for ords, _, forms, doc, form, count in _word_counts(b, 4096):
                w = np.array([idf.get(x, np.nan) for x in forms], float)[form]
                rare = np.isnan(w)
                whole, rest = (np.bincount(doc[~rare], x, len(ords)).astype(np.int64) for x in _nine((count[~rare] * w[~rare]) ** 2))
                n, m = len(ords), int(rare.sum())
                terms = pa.array([None] * n + [forms[i] for i in form[rare].tolist()], pa.string())
                cols = [(ords, ords[doc[rare]]), (np.zeros(n, np.int64), count[rare]), (whole, np.zeros(m, np.int64)), (rest, np.zeros(m, np.int64))]
                ord_, tf, whole, rest = (pa.array(np.concatenate(x)) for x in cols)
                yield pa.RecordBatch.from_arrays([ord_, terms, tf, whole, rest], names=names)

    rows = cut(words.select("ord", "words", F.lit(0).cast("bigint").alias("len")).mapInArrow(run, "ord bigint, term string, tf bigint, whole bigint, rest bigint"))
    x = F.col("tf") * F.col("idf")
    rare = rows.filter("term is not null").select("ord", "term", "tf").join(weights.filter(F.col("df") < least).select("term", "idf"), "term").select("ord", (x * x).alias("x"))
    rare = rare.select("ord", F.floor("x").alias("whole"), F.floor((F.col("x") - F.floor("x")) * NANO + 0.5).alias("rest"))
    return rows.filter("term is null").select("ord", "whole", "rest").union(rare).groupBy("ord").agg(F.sum("whole").alias("whole"), F.sum("rest").alias("rest"))


def cosine_best(file: TermFile, norms: DataFrame, weights: DataFrame, terms: DataFrame, k: int) -> DataFrame | None:
    """query_id, ord, rel: by block, the k best of each request by the cosine of tf * idf vectors, to six digits, ties by document. file: an
    inverted file of the terms (query_id, term, qf); weights: term, idf of all words. None where the terms are too many for every task."""
    listed = terms.select("query_id", "term", "qf").limit(MOST_PAIRS + 1).collect()
    if len(listed) > MOST_PAIRS:
        return None
    idf = dict(map(tuple, weights.join(hinted(terms.select("term").distinct()), "term", "left_semi").select("term", "idf").collect()))
    n, span, place = len(file.terms), _span(len(file.terms)), {t: i for i, t in enumerate(file.terms)}
    pairs = sorted((place[t], q, qf * idf[t]) for q, t, qf in listed if t in idf)
    ids = sorted({q for _, q, _ in pairs})
    of, y = np.searchsorted(np.array(ids, np.int64), np.array([q for _, q, _ in pairs], np.int64)), np.array([x for _, _, x in pairs], float)
    many, own_idf = np.bincount(np.array([i for i, _, _ in pairs], np.int64), minlength=n), np.array([idf.get(t, 0.0) for t in file.terms], float)
    firsts, qsq = many.cumsum() - many, _summed(of, y * y, len(ids))

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        held: dict[int, tuple] = {}
        order = np.argsort(np.array(right["ord"], np.int64))
        docs, whole, rest = (np.array(right[c], np.int64)[order] for c in ("ord", "whole", "rest"))
        squares, step = _joined(whole.astype(float), rest.astype(float)), _step(len(ids))
        for _, ords, _, _, tf in _stored(left.to_batches(), n):
            for i in range(0, len(ords), step):
                o = ords[i : i + step]
                d, t = np.nonzero(tf[i : i + step])
                per = many[t]
                pair = np.repeat(firsts[t] - (per.cumsum() - per), per) + np.arange(per.sum())
                cell = of[pair] * len(o) + np.repeat(d, per)
                dot = _summed(cell, np.repeat(tf[i + d, t] * own_idf[t], per) * y[pair], len(ids) * len(o)).reshape(len(ids), -1)
                both = np.sqrt(squares[np.searchsorted(docs, o)] * qsq[:, None])
                rel = np.floor(np.divide(dot, both, out=np.zeros_like(dot), where=both > 0) * NANO).astype(np.int64)
                cand = (np.bincount(cell, minlength=dot.size) > 0).reshape(dot.shape)
                for q in np.flatnonzero(cand.any(1)).tolist():
                    own, r = o[cand[q]], rel[q, cand[q]]
                    if q in held:
                        own, r = np.concatenate([held[q][0], own]), np.concatenate([held[q][1], r])
                    best_ = np.lexsort((own, -((r + 500) // 1000)))[:k]
                    held[q] = own[best_], r[best_]
        none = [np.zeros(0, np.int64)]
        cols = [np.full(len(x), q) for q, (x, _) in held.items()], [x for x, _ in held.values()], [r for _, r in held.values()]
        return pa.table([pa.array(np.concatenate([*c, *none]), pa.int64()) for c in cols], names=["q", "ord", "rel"])

    by_block = norms.withColumn("block", F.expr(f"(ord - 1) div {span}"))
    return _named(file.rows.groupBy("block").cogroup(by_block.groupBy("block")).applyInArrow(run, "q bigint, ord bigint, rel bigint"), "q", "query_id", ids, "bigint")


# ---- requests ----


@dataclass(frozen=True)
class Asked:
    """Weights of all requests as arrays, sorted by request."""

    ids: list[int]
    starts: np.ndarray
    at: np.ndarray
    w: np.ndarray
    selected: np.ndarray
    rest: np.ndarray
    n_terms: np.ndarray
    kd: float
    lam: float
    len_corr: float
    avg_len: float
    n: int

    @cached_property
    def _ups(self) -> np.ndarray:
        return np.ceil(NANO * self.w)

    @cached_property
    def _exact(self) -> bool:
        """Whether sums of a request's weights are whole numbers that a double holds."""
        return len(self.at) > 0 and np.add.reduceat(np.abs(self._ups), self.starts).max() < 1 << 53

    @cached_property
    def _positive(self) -> bool:
        return bool((self._ups[self.selected] > 0).all())

    @cached_property
    def _by_term(self) -> tuple[tuple, tuple]:
        """Of all weights, and of the selected: places sorted by term, and the first and number of each term; and each weight's request."""
        out = []
        for some in (np.arange(len(self.at)), np.flatnonzero(self.selected)):
            some = some[np.argsort(self.at[some], kind="stable")]
            firsts = np.searchsorted(self.at[some], np.arange(self.n + 1))
            out.append((some, firsts[:-1], np.diff(firsts)))
        return tuple(out)

    @cached_property
    def _request(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.ids)), np.diff(np.append(self.starts, len(self.at))))

    def _cells(self, d: np.ndarray, t: np.ndarray, n_docs: int, selected: bool) -> tuple[np.ndarray, np.ndarray]:
        """For terms t of documents d, each of their weights (its place, and request and document as one number)."""
        order, firsts, many = self._by_term[selected]
        per = many[t]
        at = order[np.repeat(firsts[t] - (per.cumsum() - per), per) + np.arange(per.sum())]
        return at, self._request[at] * n_docs + np.repeat(d, per)

    def moved(self, p: SearchParams) -> np.ndarray:
        """By how much the bounds of each request's candidates are greater under p, which differs in gamma alone."""
        return _rest(self._request, self.w, self.selected, self.n_terms, p) - self.rest

    def evaluate(self, lens: np.ndarray, hit: np.ndarray, tf: np.ndarray, need_rel: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray | None]:
        """candidate, ub and rel for documents and requests; the same nano-units as in `scoring`."""
        shape = len(self.ids), len(lens)  # a request's documents lie together
        d, t = np.nonzero(hit)
        if self._exact:
            at, cell = self._cells(d, t, len(lens), True)
            ub = np.bincount(cell, self._ups[at], shape[0] * shape[1]).astype(np.int64)
            cand = (ub > 0 if self._positive else np.bincount(cell, minlength=len(ub)) > 0).reshape(shape).T
            ub = ub.reshape(shape).T + self.rest
        else:
            cols = hit[:, self.at] & self.selected
            cand = np.logical_or.reduceat(cols, self.starts, axis=1)
            ub = np.add.reduceat(np.where(cols, np.ceil(NANO * self.w).astype(np.int64), 0), self.starts, axis=1) + self.rest
        if not need_rel:
            return cand, ub, None
        norm = self.kd * (self.lam * lens.astype(float) / self.avg_len + (1.0 - self.lam))
        f = tf[d, t].astype(float)
        d, t, f = d[f > 0], t[f > 0], f[f > 0]
        share = f / (norm[d] + f)
        if self._exact:
            at, cell = self._cells(d, t, len(lens), False)
            part = np.floor(NANO * (self.w[at] * np.repeat(share, self._by_term[False][2][t])))
            rel = np.bincount(cell, part, shape[0] * shape[1]).astype(np.int64).reshape(shape).T
        else:
            shares = np.zeros(hit.shape)
            shares[d, t] = share
            rel = np.add.reduceat(np.floor(NANO * (self.w * shares[:, self.at])).astype(np.int64), self.starts, axis=1)
        if self.len_corr:
            most = NANO * self.len_corr * self.n_terms.astype(float)
            rel = rel + np.floor(most * (self.avg_len - lens[:, None]) / (self.avg_len + lens[:, None])).astype(np.int64)
        return cand, ub, rel

    def pieces(self, batches, need_rel: bool = True):
        """block, ords, candidate, ub, rel in pieces of bounded size."""
        step = max(16, 4_000_000 // max(len(self.at), 1))
        for block, ords, lens, hit, tf in _stored(batches, self.n):
            for i in range(0, len(ords), step):
                j = slice(i, i + step)
                yield block, ords[j], *self.evaluate(lens[j], hit[j], tf[j], need_rel)


def asked(weights: DataFrame, terms: list[str], avg_len: float, p: SearchParams) -> Asked | None:
    """weights: query_id, term, w and, where only some terms find candidates, selected. None where they are too many for every task."""
    place = {t: i for i, t in enumerate(terms)}
    weights = weights if "selected" in weights.columns else weights.withColumn("selected", F.lit(True))
    rows = weights.select("query_id", "term", "w", "selected").limit(MOST_PAIRS + 1).collect()
    if len(rows) > MOST_PAIRS or any(r["w"] is None for r in rows):
        return None
    rows = sorted((r["query_id"], place[r["term"]], r["w"], r["selected"]) for r in rows)
    ids = sorted({r[0] for r in rows})
    q = np.searchsorted(np.array(ids, np.int64), np.array([r[0] for r in rows], np.int64))
    at, w, selected = np.array([r[1] for r in rows], np.int64), np.array([r[2] for r in rows], float), np.array([r[3] for r in rows], bool)
    n_terms = np.bincount(q, minlength=len(ids))
    return Asked(ids, np.searchsorted(q, np.arange(len(ids))), at, w, selected, _rest(q, w, selected, n_terms, p), n_terms, float(p.kd), float(p.lam), float(p.len_corr), float(avg_len), len(terms))


def _rest(q: np.ndarray, w: np.ndarray, selected: np.ndarray, n_terms: np.ndarray, p: SearchParams) -> np.ndarray:
    """What the bounds of all candidates of a request have in common."""
    rest = np.zeros(len(n_terms), np.int64)
    np.add.at(rest, q[~selected], np.ceil(NANO * (p.gamma * w[~selected])).astype(np.int64))
    return rest + np.ceil(NANO * p.len_corr * n_terms).astype(np.int64)


def _best(q: int, ords: np.ndarray, value: np.ndarray, k: int | None) -> list[tuple[int, int, int]]:
    order = np.lexsort((ords, -value))[:k]
    return list(zip([q] * len(order), ords[order].tolist(), value[order].tolist()))


def _table(rows: Iterator[tuple], names: str) -> Iterator[pa.RecordBatch]:
    return _batches(rows, names)


def best(file: TermFile, a: Asked, k: int, value: str = "rel") -> DataFrame:
    """query_id, ord, rel (or ub): the k best of each request by block, from which `scoring.ranking` takes the k best of all."""

    def run(batches):
        held: dict[int, tuple] = {}
        for _, ords, cand, ub, rel in a.pieces(batches, value == "rel"):
            v = rel if value == "rel" else ub
            for q in range(len(a.ids)):
                own = cand[:, q]
                o, x = ords[own], v[own, q]
                if q in held:
                    o, x = np.concatenate([held[q][0], o]), np.concatenate([held[q][1], x])
                order = np.lexsort((o, -x))[:k]
                held[q] = o[order], x[order]
        return _table(((q, o, x) for q, (os, xs) in held.items() for o, x in zip(os.tolist(), xs.tolist())), f"q bigint, ord bigint, {value} bigint")

    return _named(file.rows.mapInArrow(run, f"q bigint, ord bigint, {value} bigint"), "q", "query_id", a.ids, "bigint")


def holding_all(file: TermFile, terms: DataFrame) -> DataFrame | None:
    """query_id, ord of the documents in which every term of a request occurs."""
    a = asked(terms.select("query_id", "term", F.lit(1.0).alias("w")).distinct(), file.terms, 1.0, SearchParams())
    if a is None:
        return None

    def run(batches):
        def found():
            for _, ords, _, _, tf in _stored(batches, a.n):
                step = max(16, 4_000_000 // max(len(a.at), 1))
                for i in range(0, len(ords), step):
                    d, q = np.nonzero(np.logical_and.reduceat(tf[i : i + step][:, a.at] > 0, a.starts, axis=1))
                    yield from zip(q.tolist(), ords[i : i + step][d].tolist())

        return _table(found(), "q bigint, ord bigint")

    return _named(file.rows.mapInArrow(run, "q bigint, ord bigint"), "q", "query_id", a.ids, "bigint")


def candidates_of_all(file: TermFile, settings: list[Asked]) -> list[dict[int, int]]:
    """For each setting, n_candidates by request, of the requests that have any: all in one pass, in which neither frequencies nor bounds are made."""
    parts = []
    for a in settings:
        at = a.at[a.selected]
        q = np.repeat(np.arange(len(a.ids)), np.diff(np.append(a.starts, len(a.at))))[a.selected]
        some, starts = np.unique(q, return_index=True)  # requests without selected terms have no candidates
        parts.append((some, at, starts))
    n, width = len(file.terms), (len(file.terms) + 7) // 8

    def run(batches):
        sums = [np.zeros(len(a.ids), np.int64) for a in settings]
        step = max(16, 4_000_000 // max(n, *(len(at) for _, at, _ in parts)))
        for batch in batches:
            for mask in batch.column(0).to_pylist():
                packed = np.frombuffer(mask, np.uint8).reshape(-1, width)
                for i in range(0, len(packed), step):
                    hit = np.ascontiguousarray(np.unpackbits(packed[i : i + step], axis=1, bitorder="little").T)  # a row for each term
                    for own, (some, at, starts) in zip(sums, parts):
                        if len(at):
                            own[some] += np.bitwise_or.reduceat(hit[at], starts, axis=0).sum(1, dtype=np.int64)
        return _table(((k, q, c) for k, own in enumerate(sums) for q, c in enumerate(own.tolist()) if c), "k bigint, q bigint, n bigint")

    rows = file.rows.select("mask").mapInArrow(run, "k bigint, q bigint, n bigint").groupBy("k", "q").agg(F.sum("n").alias("n")).collect()
    out: list[dict[int, int]] = [{} for _ in settings]
    for k, q, c in rows:
        out[k][settings[k].ids[q]] = c
    return out


def candidates(file: TermFile, a: Asked) -> DataFrame:
    """query_id, n_candidates of the requests that have any."""

    def run(batches):
        n = np.zeros(len(a.ids), np.int64)
        for _, _, cand, _, _ in a.pieces(batches, False):
            n += cand.sum(0)
        return _table(((q, c) for q, c in enumerate(n.tolist()) if c), "q bigint, n bigint")

    sums = file.rows.mapInArrow(run, "q bigint, n bigint").groupBy("q").agg(F.sum("n").alias("n_candidates"))
    return _named(sums, "q", "query_id", a.ids, "bigint")


def tightness(file: TermFile, a: Asked) -> DataFrame:
    """avg_ratio of scores to bounds over all candidates, each ratio to nine digits."""

    def run(batches):
        n = total = 0
        for _, _, cand, ub, rel in a.pieces(batches):
            u, r = ub[cand], rel[cand].astype(float)
            x = np.where(u > 0, np.floor(np.divide(r, u, out=np.ones_like(r), where=u > 0) * 1e9 + 0.5), 1e9)
            n, total = n + len(u), total + int(x.astype(np.int64).sum())
        return _table(iter([(n, total)]), "n bigint, total bigint")

    # totals of a task are whole numbers of 1e-9: 9 thousand million candidates fit
    rows = file.rows.mapInArrow(run, "n bigint, total bigint").agg(F.sum("n").alias("n"), F.sum(F.col("total").cast("decimal(38,0)")).alias("total"))
    return rows.select(F.round((F.col("total").cast("double") / F.lit(1e9)) / F.col("n"), 6).alias("avg_ratio"))


def judged_ranks(file: TermFile, a: Asked, judged: DataFrame) -> DataFrame | None:
    """query_id, rank of the judged documents (query_id, doc_id) among all candidates by score, without a ranking of all: the documents
    before each of them are counted. Judged documents that are no candidates have none."""
    rows = judged.select("query_id", "doc_id").distinct().limit(MOST_PAIRS + 1).collect()
    if len(rows) > MOST_PAIRS:
        return None
    number = {x: i for i, x in enumerate(a.ids)}
    wanted: dict[int, set] = {}
    for q, d in rows:
        if q in number:
            wanted.setdefault(number[q], set()).add(d + 1)
    lists = {q: np.array(sorted(s), np.int64) for q, s in wanted.items()}

    def own(batches):
        def found():
            for _, ords, cand, _, rel in a.pieces(batches):
                for q, some in lists.items():
                    for i in np.flatnonzero(cand[:, q] & np.isin(ords, some)).tolist():
                        yield q, int(ords[i]), int(rel[i, q])

        return _table(found(), "q bigint, ord bigint, rel bigint")

    marks: dict[int, list] = {}
    for q, o, r in file.rows.mapInArrow(own, "q bigint, ord bigint, rel bigint").collect():
        marks.setdefault(q, []).append((r, -o))
    worst = {q: np.array(sorted(m), np.int64) for q, m in marks.items()}  # rel rising, later documents first

    def before(batches):
        seen = {q: np.zeros(len(m) + 1, np.int64) for q, m in worst.items()}
        for _, ords, cand, _, rel in a.pieces(batches):
            for q, m in worst.items():
                c = cand[:, q]
                r, o = rel[c, q], ords[c]
                low, high = np.searchsorted(m[:, 0], r, "left"), np.searchsorted(m[:, 0], r, "right")
                for i in np.flatnonzero(high > low).tolist():
                    low[i] += np.searchsorted(m[low[i] : high[i], 1], -o[i], "left")
                seen[q] += np.bincount(low, minlength=len(m) + 1)
        return _table(((q, j, n) for q, x in seen.items() for j, n in enumerate(x.tolist()) if n), "q bigint, j bigint, n bigint")

    ranks = {q: np.zeros(len(m) + 1, np.int64) for q, m in worst.items()}
    for q, j, n in file.rows.mapInArrow(before, "q bigint, j bigint, n bigint").groupBy("q", "j").agg(F.sum("n").alias("n")).collect():
        ranks[q][j] = n
    # a document that is better than j marks comes before marks 0 to j - 1
    out = [(a.ids[q], int(r) + 1) for q, x in ranks.items() for r in x[::-1].cumsum()[::-1][1:]]
    return file.rows.sparkSession.createDataFrame(out, "query_id bigint, rank bigint")


# ---- places and stop steps ----


class Places:
    """Candidates of all requests with their places: by falling bound, ties by document. The places that come before a block's own candidates
    of a bound are counted by block; nothing is sorted but inside a block."""

    def __init__(self, file: TermFile, a: Asked):
        self.file, self.a = file, a

        def run(batches):
            def sums():
                held, last = {}, None
                for block, _, cand, ub, _ in a.pieces(batches, False):
                    if block != last:
                        yield from ((last, q, u, n) for (q, u), n in held.items())
                        held, last = {}, block
                    for q in range(len(a.ids)):
                        for u, n in zip(*(x.tolist() for x in np.unique(ub[cand[:, q], q], return_counts=True))):
                            held[q, u] = held.get((q, u), 0) + n
                yield from ((last, q, u, n) for (q, u), n in held.items())

            return _table(sums(), "block bigint, q bigint, ub bigint, n bigint")

        rows = file.rows.mapInArrow(run, "block bigint, q bigint, ub bigint, n bigint")
        self.by_block = cut(rows.groupBy("block", "q", "ub").agg(F.sum("n").alias("n")))
        sums = cut(self.by_block.groupBy("q", "ub").agg(F.sum("n").alias("n")))
        self.bounds = None
        if sums.count() <= MOST_COUNTS:
            t = sums.orderBy("q", "ub").toArrow()
            q, ub, n = (np.array(t[c], np.int64) for c in ("q", "ub", "n"))
            ends = np.searchsorted(q, np.arange(len(a.ids) + 1))
            self.bounds = [(ub[i:j], n[i:j][::-1].cumsum()[::-1]) for i, j in zip(ends[:-1], ends[1:])]  # rising bounds; candidates at or over each

    def totals(self) -> dict[int, int]:
        return {q: int(upto[0]) for q, (_, upto) in enumerate(self.bounds) if len(upto)}

    @cached_property
    def firsts(self) -> DataFrame:
        """block, q, ub, first: candidates of a bound in the blocks before."""
        before = F.coalesce(F.sum("n").over(Window.partitionBy("q", "ub").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        return cut(self.by_block.select("block", "q", "ub", before.alias("first")))

    def over(self, make: Callable, names: str, need_rel: bool = True) -> DataFrame:
        """Rows of make(pieces), pieces being q, ords, ub, pos and rel of one request's candidates in some documents of a block, for each block."""
        a, bounds, firsts = self.a, self.bounds, self.firsts

        def run(left: pa.Table, right: pa.Table) -> pa.Table:
            order = np.lexsort((np.array(right["ub"], np.int64), np.array(right["q"], np.int64)))
            q_, u_, f_ = (np.array(right[c], np.int64)[order] for c in ("q", "ub", "first"))
            ends = np.searchsorted(q_, np.arange(len(a.ids) + 1))
            own = [(u_[i:j], f_[i:j].copy()) for i, j in zip(ends[:-1], ends[1:])]
            for q, (u, f) in enumerate(own):
                b, upto = bounds[q]
                i = np.searchsorted(b, u, "right")
                f += np.append(upto, 0)[i] if len(u) else 0

            def pieces():
                # rows of a block come in any order; their first documents order them
                at = sorted(range(len(left)), key=lambda i: np.frombuffer(left["ords"][i].as_py(), np.int64)[0])
                for _, ords, cand, ub, rel in a.pieces(left.take(at).to_batches(), need_rel):
                    for q, (u, f) in enumerate(own):
                        some = np.flatnonzero(cand[:, q])
                        if not len(some):
                            continue
                        i = np.searchsorted(u, ub[some, q])
                        by = np.argsort(i, kind="stable")
                        runs = np.bincount(i, minlength=len(u))
                        nth = np.empty(len(some), np.int64)
                        nth[by] = np.arange(len(some)) - (runs.cumsum() - runs)[i[by]]
                        pos = f[i] + nth + 1
                        f += runs
                        yield q, ords[some], ub[some, q], pos, rel[some, q] if need_rel else None

            return make(pieces())

        return self.file.rows.groupBy("block").cogroup(firsts.groupBy("block")).applyInArrow(run, names)

    def rows(self, need_rel: bool = True) -> DataFrame:
        """query_id, ord, ub, pos and, if needed, rel of all candidates."""
        names = "query_id bigint, ord bigint, ub bigint, pos bigint" + ", rel bigint" * need_rel
        ids = np.array(self.a.ids, np.int64)

        def make(pieces):
            cols = [(np.full(len(o), ids[q]), o, u, pos, *([r] if need_rel else [])) for q, o, u, pos, r in pieces]
            arrays = [np.concatenate(c) for c in zip(*cols)] if cols else [np.zeros(0, np.int64)] * (4 + need_rel)
            return pa.table([pa.array(x) for x in arrays], [x.split()[0] for x in names.split(", ")])

        return self.over(make, names, need_rel)

    def stops(self, p: SearchParams, ks: list[int]) -> dict[int, dict[int, int]]:
        """k to request to l_star: documents opened one by one until k are final; all, where there are fewer than k."""
        return self.stops_of([p], ks)[0]

    def stops_of(self, settings: list[SearchParams], ks: list[int]) -> list[dict[int, dict[int, int]]]:
        """... for many settings in one pass. They differ in gamma, which moves all bounds of a request alike and so leaves the places, and in what
        the stop test makes of bounds (alpha, ties)."""
        totals, most, bounds = self.totals(), max(ks), self.bounds
        tests = [(float(p.alpha), "left" if p.ties == "total" else "right", self.a.moved(p)) for p in settings]

        def make(pieces):
            held: dict[tuple[int, int], np.ndarray] = {}
            for q, _, _, pos, rel in pieces:
                b, upto = bounds[q]
                upto, rel = np.append(upto, 0), rel.astype(float)
                for s, (alpha, side, moved) in enumerate(tests):
                    f = np.maximum(pos, upto[np.searchsorted(alpha * (b + moved[q]), rel, side)])
                    f = np.concatenate([held[s, q], f]) if (s, q) in held else f
                    held[s, q] = np.partition(f, most - 1)[:most] if len(f) > most else f
            none = [np.zeros(0, np.int64)]
            s, q = (np.concatenate([np.full(len(f), key[i]) for key, f in held.items()] + none) for i in (0, 1))
            return pa.table({"s": pa.array(s, pa.int64()), "q": pa.array(q, pa.int64()), "f": pa.array(np.concatenate([*held.values(), *none]), pa.int64())})

        found: dict[tuple[int, int, int], int] = {}
        if most:
            nth = F.row_number().over(Window.partitionBy("s", "q").orderBy("f"))
            steps = self.over(make, "s bigint, q bigint, f bigint").withColumn("nth", nth).filter(F.col("nth").isin(ks))
            found = {(r["s"], r["q"], r["nth"]): r["f"] for r in steps.collect()}
        return [{k: {q: 0 if k == 0 else found.get((s, q, k), n) for q, n in totals.items()} for k in ks} for s in range(len(settings))]

    def answer(self, p: SearchParams, stops: dict[int, int]) -> DataFrame:
        """query_id, ord, rel: by block, the k best of the documents that are opened before the stop."""
        k = p.k

        def make(pieces):
            held: dict[int, tuple] = {}
            for q, ords, _, pos, rel in pieces:
                near = pos <= stops[q]
                o, r = ords[near], rel[near]
                if q in held:
                    o, r = np.concatenate([held[q][0], o]), np.concatenate([held[q][1], r])
                order = np.lexsort((o, -r))[:k]
                held[q] = o[order], r[order]
            none = np.zeros(0, np.int64)
            q = np.concatenate([np.full(len(o), q) for q, (o, _) in held.items()] + [none])
            return pa.table({"q": pa.array(q, pa.int64()), "ord": pa.array(np.concatenate([o for o, _ in held.values()] + [none]), pa.int64()), "rel": pa.array(np.concatenate([r for _, r in held.values()] + [none]), pa.int64())})

        return _named(self.over(make, "q bigint, ord bigint, rel bigint"), "q", "query_id", self.a.ids, "bigint")

    def frame(self, values: dict[int, int], name: str) -> DataFrame:
        ids = self.a.ids
        return self.file.rows.sparkSession.createDataFrame([(ids[q], v) for q, v in values.items()], f"query_id bigint, {name} bigint")
