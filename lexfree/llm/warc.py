"""Web archives in ZIP packages: writing them, and range-reading records without extraction.

A package holds stored members of gzipped WARC records (each record its own gzip member, so it can be read alone) and stored indexes
with a line for each record: its number, offset, length and archive. The reader finds the members through the central directory, by its ZIP64
form where there is one, and reads nothing but directory, index and the records asked for."""

from __future__ import annotations

import gzip
import hashlib
import io
import re
import struct
import uuid
import zipfile
from collections.abc import Iterator
from dataclasses import dataclass
from urllib.parse import quote

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, join_groups, spread

#: Folders of a package's archives and indexes, and the names that the writer gives its own.
ARCHIVES, INDEXES = "archive/", "indexes/"
DATA, INDEX = f"{ARCHIVES}data.warc.gz", f"{INDEXES}index.cdx"
#: Payloads of fewer bytes are always stored in full.
LEAST_REVISIT = 100
#: Fixed values of the ZIP format: signatures and sizes of its structures.
END, END64_AT, END64, ENTRY, LOCAL = b"PK\x05\x06", b"PK\x06\x07", b"PK\x06\x06", b"PK\x01\x02", b"PK\x03\x04"


def filesystem(path: str):
    """The Arrow file system of a URI or local path, and the path in it."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path) if re.match(r"\w+:", path) else (fs.LocalFileSystem(), path)


# ---- records ----


def _clean(value: str) -> str:
    """Header values hold no control characters."""
    return quote(value, safe="".join(map(chr, range(33, 127))) + " ") if re.search(r"[^\x20-\x7e]", value) else value


def record(page_id, url, payload: bytes, digest: str, record_type: str, refers_to) -> bytes:
    """One WARC record; a revisit carries the HTTP header, with the payload's length, but no payload."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http + (payload if record_type == "response" else b"")
    name = lambda x: "none" if x is None else str(x)
    head = ["WARC/1.1", f"WARC-Type: {record_type}", f"WARC-Record-ID: <urn:page:{name(page_id)}>", "WARC-Date: 2000-01-01T00:00:00Z"]
    if isinstance(url, str):
        head.append(f"WARC-Target-URI: {_clean(url)}")
    head += [f"WARC-Refers-To: <urn:page:{name(refers_to)}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"] * (record_type == "revisit")
    head += [f"WARC-Payload-Digest: sha256:{digest}", "Content-Type: application/http;msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def _headers(block: bytes) -> dict[str, str]:
    return {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in block.decode("utf-8", "replace").split("\r\n")[1:])}


def parse_record(data: bytes) -> dict:
    """What a record says and holds; its payload's digest is computed anew and must be the one it names."""
    head, _, rest = data.partition(b"\r\n\r\n")
    if not head.startswith(b"WARC/"):
        raise ValueError("no WARC record at this place")
    h = _headers(head)
    block = rest[: int(h["content-length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    kind, told = h["warc-type"], h["warc-payload-digest"].removeprefix("sha256:")
    if kind == "response":
        digest, size = hashlib.sha256(payload).hexdigest(), len(payload)
        if digest != told:
            raise ValueError(f"payload of {h['warc-record-id']} does not match its digest")
    else:
        digest, size, payload = told, int(_headers(http)["content-length"]), None
    number = lambda x: None if x is None or x[10:-1] == "none" else int(x[10:-1])
    return {"page_id": number(h["warc-record-id"]), "url": h.get("warc-target-uri"), "payload": payload, "payload_bytes": size, "payload_digest": digest, "record_type": kind, "refers_to": number(h.get("warc-refers-to"))}


# ---- packages ----


def package(records: list[bytes] | dict[str, list[bytes]], zip64: bool = False) -> bytes:
    """A ZIP package of these records, or of several archives by name, with one index whose lines hold a record's number, offset, length
    and archive. zip64: with ZIP64 structures even where the sizes do without."""
    archives = records if isinstance(records, dict) else {DATA.removeprefix(ARCHIVES): records}
    index, members = [], {}
    for name, own in archives.items():
        data, at = io.BytesIO(), 0
        for r in own:
            z = gzip.compress(r, 6, mtime=0)
            data.write(z)
            index.append(f"{len(index)} {at} {len(z)} {name}")
            at += len(z)
        members[f"{ARCHIVES}{name}"] = data.getvalue()
    out = io.BytesIO()
    with zipfile.ZipFile(out, "w", zipfile.ZIP_STORED, allowZip64=True) as z:
        for name, content in (*members.items(), (INDEX, "\n".join(index).encode())):
            with z.open(zipfile.ZipInfo(name, (2000, 1, 1, 0, 0, 0)), "w", force_zip64=zip64) as f:
                f.write(content)
    return _with_end64(out.getvalue()) if zip64 else out.getvalue()


def _with_end64(data: bytes) -> bytes:
    """The same package with a ZIP64 end record that the plain end record defers to."""
    at = data.rindex(END)
    count, size, offset = struct.unpack("<HII", data[at + 10 : at + 20])
    end64 = END64 + struct.pack("<QHHIIQQQQ", 44, 45, 45, 0, 0, count, count, size, offset)
    locator = END64_AT + struct.pack("<IQI", 0, at, 1)
    return data[:at] + end64 + locator + END + struct.pack("<HHHHIIH", 0, 0, 0xFFFF, 0xFFFF, 0xFFFFFFFF, 0xFFFFFFFF, 0)


@dataclass(frozen=True)
class Member:
    name: str
    method: int
    offset: int
    size: int


class PackageReader:
    """Directory and ranges of a ZIP package. read_at(length, offset) gives bytes of it; size is the whole package's."""

    def __init__(self, read_at, size: int):
        self.read_at, self.size = read_at, size
        self.members = {m.name: m for m in self._directory()}

    def _directory(self) -> Iterator[Member]:
        tail_at = max(0, self.size - (22 + 65535 + 20))
        tail = self.read_at(self.size - tail_at, tail_at)
        # a comment may hold the signature too: the end record is the one whose comment ends the package
        at = len(tail)
        while (at := tail.rfind(END, 0, at)) >= 0 and at + 22 + struct.unpack("<H", tail[at + 20 : at + 22])[0] != len(tail):
            pass
        if at < 0:
            raise ValueError("not a ZIP package")
        count, size, offset = struct.unpack("<HII", tail[at + 10 : at + 20])
        if at >= 20 and tail[at - 20 : at - 16] == END64_AT:
            end64 = struct.unpack("<Q", tail[at - 12 : at - 4])[0]
            head = self.read_at(56, end64)
            if head[:4] != END64:
                raise ValueError("no ZIP64 end record where the locator points")
            count, size, offset = struct.unpack("<QQQ", head[32:56])
        entries, at = self.read_at(size, offset), 0
        for _ in range(count):
            if entries[at : at + 4] != ENTRY:
                raise ValueError("broken central directory")
            method, = struct.unpack("<H", entries[at + 10 : at + 12])
            packed, full, n_name, n_extra, n_comment = struct.unpack("<IIHHH", entries[at + 20 : at + 34])
            local, = struct.unpack("<I", entries[at + 42 : at + 46])
            name = entries[at + 46 : at + 46 + n_name].decode()
            extra = entries[at + 46 + n_name : at + 46 + n_name + n_extra]
            while len(extra) >= 4:
                tag, n = struct.unpack("<HH", extra[:4])
                if tag == 1:  # ZIP64: the fields that do not fit, in this order
                    wide = iter(struct.unpack(f"<{n // 8}Q", extra[4 : 4 + n // 8 * 8]))
                    full = next(wide) if full == 0xFFFFFFFF else full
                    packed = next(wide) if packed == 0xFFFFFFFF else packed
                    local = next(wide) if local == 0xFFFFFFFF else local
                extra = extra[4 + n :]
            head = self.read_at(30, local)
            if head[:4] != LOCAL:
                raise ValueError(f"no local header of {name}")
            skip = sum(struct.unpack("<HH", head[26:30]))
            yield Member(name, method, local + 30 + skip, packed)
            at += 46 + n_name + n_extra + n_comment

    def stored(self, name: str) -> Member:
        m = self.members[name]
        if m.method:
            raise ValueError(f"{name} is compressed in the package; its ranges can't be read")
        return m

    def index(self) -> list[tuple[int, int]]:
        """Offset in the package and length of each record that any index of the package names, in the order of the package.

        A line names its archive last; one that does not means the only archive there is."""
        archives = [self.stored(m) for m in self.members if m.startswith(ARCHIVES) and not m.endswith("/")]
        by_name = {m.name.removeprefix(ARCHIVES): m for m in archives}
        out = set()
        for name in self.members:
            if not name.startswith(INDEXES) or name.endswith("/"):
                continue
            m = self.stored(name)
            for line in (self.read_at(m.size, m.offset).decode().splitlines() if m.size else []):
                if line.strip():
                    _, offset, length, *own = line.split(" ", 3)
                    if own and own[0] not in by_name or not own and len(archives) != 1:
                        raise ValueError(f"{name} names no archive of the package: {line}")
                    data = by_name[own[0]] if own else archives[0]
                    if int(offset) + int(length) > data.size:
                        raise ValueError(f"{name} reaches beyond {data.name}")
                    out.add((data.offset + int(offset), int(length)))
        return sorted(out)


# ---- tables ----


def classify(pages: DataFrame, scratch: Scratch) -> DataFrame:
    """pages with payload_digest, payload_bytes, record_type and refers_to.

    Only digests of payloads that occur again go through the grouping; it takes a row for each digest and task."""
    html = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    rows = pages.select("page_id", "url", "html", F.octet_length(html).cast("bigint").alias("payload_bytes"), F.sha2(html, 256).alias("payload_digest"))
    groups = rows.filter(F.col("payload_bytes") >= LEAST_REVISIT).groupBy("payload_digest").agg(F.min("page_id").alias("first_page"), F.count(F.lit(1)).alias("_n"))
    groups = scratch.save(groups.filter("_n > 1"), "groups")
    rows = join_groups(rows, groups, "payload_digest", "_n", F.col("page_id"))
    again = F.col("first_page").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first_page"))
    return rows.select("page_id", "url", "html", "payload_bytes", "payload_digest", F.when(again, "revisit").otherwise("response").alias("record_type"), F.when(again, F.col("first_page")).alias("refers_to"))


def write_packages(pages: DataFrame, folder: str, scratch: Scratch, target_bytes: int = 16 << 20, zip64: bool = False) -> DataFrame:
    """Writes the pages (page_id, url, html) as packages of about target_bytes of records into a folder all machines share, and
    returns a table of them: path, records, bytes. A task that is run again writes packages of other names; only those in the table count."""

    def write(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        fs, base = filesystem(folder)
        fs.create_dir(base, recursive=True)
        held: list[bytes] = []

        def flush() -> pd.DataFrame:
            name = f"{uuid.uuid4().hex}.zip"
            data = package(held, zip64)
            with fs.open_output_stream(f"{base}/{name}") as f:
                f.write(data)
            row = pd.DataFrame({"path": [f"{folder}/{name}"], "records": [len(held)], "bytes": [len(data)]})
            held.clear()
            return row

        size = 0
        for b in batches:
            for x in b.itertuples(index=False):
                payload = b"" if not isinstance(x.html, str) else x.html.encode("utf-8", "surrogatepass")
                held.append(record(None if pd.isna(x.page_id) else int(x.page_id), x.url, payload, x.payload_digest, x.record_type, None if pd.isna(x.refers_to) else int(x.refers_to)))
                size += len(held[-1])
                if size >= target_bytes:
                    yield flush()
                    size = 0
        if held:
            yield flush()

    done = classify(spread(pages), scratch).mapInPandas(write, "path string, records bigint, bytes bigint")
    return scratch.save(done, "packages")


def read_packages(packages: DataFrame, chunk_bytes: int = 4 << 20) -> DataFrame:
    """All records of the packages (path, bytes): page_id, url, payload (null for revisits), payload_bytes, payload_digest,
    record_type, refers_to. The indexes are read first; ranges of about chunk_bytes are then dealt out, so a large package is
    read by many tasks."""

    def plan(batches):
        for b in batches:
            for path in b["path"]:
                fs, at = filesystem(path)
                with fs.open_input_file(at) as f:
                    places = PackageReader(f.read_at, f.size()).index()
                chunk: list[tuple[int, int]] = []
                held = 0
                for i, p in enumerate(places):
                    chunk.append(p)
                    held += p[1]
                    if i == len(places) - 1 or held >= chunk_bytes:
                        yield pd.DataFrame({"path": [path], "offsets": [[x[0] for x in chunk]], "lengths": [[x[1] for x in chunk]]})
                        chunk, held = [], 0

    def fetch(batches):
        for b in batches:
            for path, offsets, lengths in zip(b["path"], b["offsets"], b["lengths"], strict=True):
                fs, at = filesystem(path)
                with fs.open_input_file(at) as f:
                    start = int(offsets[0])
                    data = f.read_at(int(offsets[-1] + lengths[-1]) - start, start)
                rows = [parse_record(gzip.decompress(data[int(o) - start : int(o) - start + int(n)])) for o, n in zip(offsets, lengths, strict=True)]
                out = pd.DataFrame(rows)
                yield out.astype({"page_id": "Int64", "refers_to": "Int64"})

    size = packages.agg(F.coalesce(F.sum("bytes"), F.lit(0))).first()[0]
    parts = max(packages.sparkSession.sparkContext.defaultParallelism, size // (16 << 20))
    chunks = packages.select("path").mapInPandas(plan, "path string, offsets array<bigint>, lengths array<bigint>")
    schema = "page_id bigint, url string, payload binary, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint"
    return chunks.repartition(int(parts), F.col("path"), F.col("offsets")[0]).mapInPandas(fetch, schema)


def archive_round_trip(pages: DataFrame, target_bytes: int = 16 << 20, zip64: bool = False) -> DataFrame:
    """Writes a WARC record for each row of pages and reads the packages back.

    Of records with equal payloads of LEAST_REVISIT bytes or more, that with the smallest page_id is the response and the others are
    revisits of it; a null page_id is never the smallest unless all are null, and then every record is a response. Repeated rows that
    share the smallest page_id are responses all. A null html is an empty payload, a null url has no header line. Empty tables give no
    packages and no rows. Other columns are not archived."""
    scratch = Scratch(pages.sparkSession, "warc")
    packages = write_packages(pages, scratch.path("archives"), scratch, target_bytes, zip64)
    return read_packages(packages)
