"""Interleaved sequences of text and media references, with media payloads stored by digest."""

from __future__ import annotations

import hashlib
import html as markup
import re
import zlib
from collections.abc import Iterator
from html.parser import HTMLParser

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, join_groups, slices, spread

#: Samples in a row of the stored image, and bytes that payloads are filled up to a multiple of.
WIDTH, FILL = 576, 255
#: Fixed values of the HTML language: elements without content, that hold media, that end a run of text, whose content is no text.
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
MEDIA = frozenset("img video audio source embed".split())
BLOCKS = frozenset("p div h1 h2 h3 h4 h5 h6 li ul ol table tr td th section article nav header footer figure figcaption blockquote pre br hr".split())
SILENT = frozenset("script style template noscript".split())


class _Reader(HTMLParser):
    """Builds the sequence: runs of text and media references in document order, each with its caption."""

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.items: list[dict] = []
        self.text: list[str] = []
        self.caption: list[str] | None = None
        self.figure: int | None = None
        self.silent = 0

    def _flush(self) -> None:
        text = re.sub(r"\s+", " ", "".join(self.text)).strip()
        self.text.clear()
        if text:
            self.items.append({"kind": "text", "text": text, "ref": None, "caption": None})

    def handle_starttag(self, tag, attrs):
        a = dict(attrs)
        if tag in SILENT:
            self.silent += 1
        if tag in BLOCKS or tag in MEDIA:
            self._flush() if self.caption is None else None
        if tag == "figure":
            self.figure = len(self.items)
        elif tag == "figcaption" and self.figure is not None:
            self.caption = []
        elif tag in MEDIA and a.get("src"):
            self.items.append({"kind": "media", "text": None, "ref": a["src"].strip(), "caption": a.get("alt") or None})

    def handle_startendtag(self, tag, attrs):
        self.handle_starttag(tag, attrs)
        if tag not in VOID:
            self.handle_endtag(tag)

    def handle_endtag(self, tag):
        if tag in SILENT:
            self.silent = max(0, self.silent - 1)
        if tag == "figcaption" and self.caption is not None:
            said = re.sub(r"\s+", " ", "".join(self.caption)).strip()
            for x in self.items[self.figure or 0 :]:
                if x["kind"] == "media":
                    x["caption"] = said or x["caption"]
            self.caption = None
        elif tag == "figure":
            self.figure = self.caption = None
        if tag in BLOCKS and self.caption is None:
            self._flush()

    def handle_data(self, data):
        if not self.silent:
            (self.text if self.caption is None else self.caption).append(data)


def parse_sequence(html: str | None) -> list[dict]:
    """Ordered items of a page: kind (text or media), text, ref, caption and pos from 0. Broken markup is read as far as it goes."""
    reader = _Reader()
    reader.feed(html or "")
    reader.close()
    reader._flush()
    return [x | {"pos": i} for i, x in enumerate(reader.items)]


ITEMS = "array<struct<pos:int,kind:string,text:string,ref:string,caption:string>>"


def sequences(pages: DataFrame, key: str = "page_id", html: str = "html") -> DataFrame:
    """key and items of every row of pages; a null or empty page has no items, repeated rows come back repeated."""

    def parse(batches):
        for b in batches:
            items = [[{k: x[k] for k in ("pos", "kind", "text", "ref", "caption")} for x in parse_sequence(h)] for h in b[html]]
            yield b[[key]].assign(items=items)

    kind = dict(pages.dtypes)[key]
    return spread(pages.select(key, html)).mapInPandas(parse, f"{key} {kind}, items {ITEMS}")


# ---- payloads ----

_MARK = b"\x89PNG\r\n\x1a\n"


def _chunk(name: bytes, data: bytes) -> bytes:
    return len(data).to_bytes(4, "big") + name + data + zlib.crc32(name + data).to_bytes(4, "big")


def encode_image(payload: bytes, width: int = WIDTH) -> bytes:
    """A greyscale PNG of 8-bit samples whose rows are the payload's; its length is a positive multiple of the width."""
    height = len(payload) // width
    rows = np.zeros((height, width + 1), np.uint8)  # each row begins with the number of its filter, 0
    rows[:, 1:] = np.frombuffer(payload, np.uint8).reshape(height, width)
    head = width.to_bytes(4, "big") + height.to_bytes(4, "big") + bytes([8, 0, 0, 0, 0])
    return _MARK + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(rows.tobytes(), 1)) + _chunk(b"IEND", b"")


def decode_image(data: bytes) -> np.ndarray:
    """Samples (rows, columns) of such an image; checksums are verified."""
    if data[:8] != _MARK:
        raise ValueError("no PNG image")
    at, size, packed = 8, (0, 0), []
    while at < len(data):
        n = int.from_bytes(data[at : at + 4], "big")
        name, body = data[at + 4 : at + 8], data[at + 8 : at + 8 + n]
        if zlib.crc32(name + body) != int.from_bytes(data[at + 8 + n : at + 12 + n], "big"):
            raise ValueError("broken chunk")
        if name == b"IHDR":
            size = int.from_bytes(body[:4], "big"), int.from_bytes(body[4:8], "big")
            if body[8:] != bytes([8, 0, 0, 0, 0]):
                raise ValueError("only plain 8-bit greyscale is read")
        elif name == b"IDAT":
            packed.append(body)
        at += 12 + n
    rows = np.frombuffer(zlib.decompress(b"".join(packed)), np.uint8).reshape(size[1], size[0] + 1)
    if rows[:, 0].any():
        raise ValueError("only unfiltered rows are read")
    return rows[:, 1:]


def fill(text: str | None) -> tuple[int, bytes]:
    """Bytes of a text, and its payload: these bytes filled up."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    short = -len(raw) % WIDTH if raw else WIDTH
    return len(raw), raw + bytes([FILL]) * short


def feature(samples: np.ndarray) -> str:
    """Counts of samples in 16 bins of brightness, mean, and mean step along the rows (thousandths), colon-joined."""
    flat = samples.reshape(-1)
    bins = np.bincount(flat >> 4, minlength=16)
    step = np.abs(np.diff(flat.astype(np.int16))).sum() if len(flat) > 1 else 0
    return ":".join(map(str, [*bins.tolist(), int(flat.sum(dtype=np.int64)) * 1000 // max(1, len(flat)), int(step) * 1000 // max(1, len(flat))]))


def page_of(text: str, ref: str, doc_id) -> str:
    """A document as a page: its text in two runs, cut at a blank near the middle, and between them the media with a caption."""
    cut = text.find(" ", len(text) // 2)
    cut = len(text) if cut < 0 else cut
    first, second = (f"<p>{markup.escape(x, quote=False)}</p>" if x.strip() else "" for x in (text[:cut], text[cut:]))
    return f'{first}<figure><img src="{ref}" alt="payload"><figcaption>document {doc_id}</figcaption></figure>{second}'


def store(docs: DataFrame, scratch: Scratch, keep_text: bool = True) -> DataFrame:
    """Writes the payload of every text as an image: doc_id, items (the parsed page that refers to it by digest; without keep_text, their
    texts are not written a second time), ref, n_bytes, media."""
    import pyarrow as pa

    kinds = [("pos", pa.int32()), ("kind", pa.string()), ("text", pa.string()), ("ref", pa.string()), ("caption", pa.string())]

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i, j in slices(b, 1):
                ids, texts = (b.column(c).slice(i, j - i).to_pylist() for c in (0, 1))
                filled = [fill(t) for t in texts]
                images = [encode_image(p) for _, p in filled]
                refs = [f"sha256:{hashlib.sha256(m).hexdigest()}" for m in images]
                items = [parse_sequence(page_of(t or "", r, d)) for t, r, d in zip(texts, refs, ids, strict=True)]
                items = items if keep_text else [[x | {"text": None} for x in page] for page in items]
                yield pa.RecordBatch.from_arrays([b.column(0).slice(i, j - i), pa.array(items, pa.list_(pa.struct(kinds))), pa.array(refs), pa.array([n for n, _ in filled], pa.int64()), pa.array(images, pa.binary())], names=["doc_id", "items", "ref", "n_bytes", "media"])

    rows = spread(docs.select(F.col("doc_id").cast("bigint"), "text"))
    return scratch.save(rows.mapInArrow(encode, f"doc_id bigint, items {ITEMS}, ref string, n_bytes bigint, media binary"), "media")


def read_back(media: DataFrame) -> DataFrame:
    """ref and what its stored bytes decode to: payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256, feature. The stored
    bytes must have the digest that the reference names."""
    import pyarrow as pa

    kinds = [("ref", pa.string()), ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())]

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i, j in slices(b, 2):
                rows = []
                for ref, n, data in zip(*(b.column(c).slice(i, j - i).to_pylist() for c in range(3)), strict=True):
                    digest = hashlib.sha256(data).hexdigest()
                    if ref != f"sha256:{digest}":
                        raise ValueError(f"stored bytes are not those of {ref}")
                    samples = decode_image(data)
                    payload = samples.tobytes()
                    rows.append((ref, n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(data), digest, feature(samples)))
                yield pa.RecordBatch.from_arrays([pa.array(c, k[1]) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=[k[0] for k in kinds])

    return media.select("ref", "n_bytes", "media").mapInArrow(decode, "ref string, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string")


def resolve(items: DataFrame, resolved: DataFrame, scratch: Scratch) -> DataFrame:
    """Media items (rows with ref) with what their payloads hold; references to nothing stored get nulls.

    Payloads are joined by digest, one row for each; a reference that very many items share is broadcast (see join_groups)."""
    fields = [c for c in resolved.columns if c != "ref"]
    groups = resolved.groupBy("ref").agg(F.count(F.lit(1)).alias("_n"), *[F.first(c).alias(c) for c in fields])  # rows of a digest are equal
    return join_groups(items, scratch.save(groups, "resolved"), "ref", "_n", F.col(items.columns[0]))


def document_media(docs: DataFrame, keep_text: bool = True) -> DataFrame:
    """Every row of docs (doc_id, text) as a page of text runs with its text's payload as an image among them: stored, read back, joined by digest.

    Returns doc_id, n_bytes, payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256, feature, pos (of the image among the page's
    items), caption, n_items and, with keep_text, text_before and text_after (of the items beside it). A null text is empty and has a payload of filling alone;
    a page of an empty or blank text is its image; a null id stays null; repeated rows come back repeated; an empty table gives no rows;
    other columns are left out."""
    scratch = Scratch(docs.sparkSession, "media")
    stored = store(docs, scratch, keep_text)
    beside = lambda step: F.element_at(F.col("items.text"), F.nullif(F.col("i.pos") + 1 + step, F.lit(0))) if step < 0 else F.get(F.col("items.text"), F.col("i.pos") + step)
    items = stored.select("doc_id", "items", F.explode("items").alias("i")).filter("i.kind = 'media'")
    items = items.select("doc_id", "i.pos", "i.ref", "i.caption", F.size("items").alias("n_items"), beside(-1).alias("text_before"), beside(1).alias("text_after"))
    out = resolve(items, read_back(stored), scratch)
    return out.select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "pos", "caption", "n_items", *["text_before", "text_after"] * keep_text)
