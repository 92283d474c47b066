"""WARC records in ZIP packages: writer, and a reader that needs no extraction.

A package is a ZIP file whose members are *stored*: a WARC file of gzipped records, and a CDX-like index (one line for
each record: id, offset, length, type).  The reader fetches the end of the package, walks the central directory (with
its ZIP64 extensions), finds where the stored members lie, reads the index, and then range-reads records.  Listed
offsets are absolute, so any single record costs one range read.

Writing: pages meet the largest id of their payload digest; that page is a ``response`` record, others of the digest
are ``revisit`` records that refer to it.  Each task writes packages under names of its own and returns their paths;
only paths that Spark committed are read, so a retried task leaves no double records.

Defined results: a null html is an empty payload; payloads shorter than ``least`` bytes are always responses; equal ids
are separate records; a null id is written as an empty record id and read back as null; an empty table gives no
package.  Columns other than ``page_id``, ``url`` and ``html`` are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import struct
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table_path, written

PACKAGE_BYTES = 64 << 20
#: Range reads closer than this are joined into one.
JOIN_GAP, JOIN_MOST = 64 << 10, 8 << 20
#: Fixed values of the ZIP format: signatures and record layouts.
LOCAL, CENTRAL, END, END64, LOCATOR64 = b"PK\x03\x04", b"PK\x01\x02", b"PK\x05\x06", b"PK\x06\x06", b"PK\x06\x07"
LOCAL_FORM, CENTRAL_FORM, END_FORM, END64_FORM = "<4s5H3I2H", "<4s6H3I5H2I", "<4s4H2IH", "<4sQ2H2I4Q"
FULL16, FULL32 = 0xFFFF, 0xFFFFFFFF
WARC_MEMBER, INDEX_MEMBER = "data.warc.gz", "index.cdx"
READ_SCHEMA = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long"


def file_system(uri: str):
    return pafs.FileSystem.from_uri(uri) if "://" in uri or uri.startswith("file:") else (pafs.LocalFileSystem(), uri)


def payload_digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def warc_record(kind: str, page_id, url: str, payload: bytes, digest: str, refers_to=None) -> bytes:
    """One gzipped record; a revisit has headers only and names the length of the payload that it stands for."""
    name = "" if page_id is None else str(page_id)
    head = [
        "WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:page:{name}>", "WARC-Target-URI: " + (url or "").replace("\r", "%0D").replace("\n", "%0A"),
        f"WARC-Payload-Digest: sha1:{digest}", f"WARC-Payload-Length: {len(payload)}", "Content-Type: text/html",
    ]
    if kind == "revisit":
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
        payload = b""
    raw = "\r\n".join([*head, f"Content-Length: {len(payload)}", "", ""]).encode() + payload + b"\r\n\r\n"
    z = zlib.compressobj(4, zlib.DEFLATED, 31)
    return z.compress(raw) + z.flush()


def parse_record(raw: bytes) -> tuple[dict[str, str], bytes]:
    data = zlib.decompress(raw, 31)
    head, _, rest = data.partition(b"\r\n\r\n")
    lines = head.decode("utf-8", "replace").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    body = rest[: int(fields["content-length"])]
    if len(body) != int(fields["content-length"]):
        raise ValueError("a record is cut")
    return fields, body


class PackageWriter:
    """Streams stored members into a ZIP; each member's size and checksum are patched into a data descriptor-free local header by buffering one member at a time."""

    def __init__(self, out, zip64: bool = False):
        self.out, self.at, self.entries, self.zip64 = out, 0, [], zip64

    def member(self, name: str, parts: list[bytes]) -> int:
        """Write one stored member; returns the offset of its first byte."""
        size, crc, label, start = sum(map(len, parts)), 0, name.encode(), self.at
        for x in parts:
            crc = zlib.crc32(x, crc)
        wide = self.zip64 or size >= FULL32
        extra = struct.pack("<2H2Q", 1, 16, size, size) if wide else b""
        short = FULL32 if wide else size
        self._put(struct.pack(LOCAL_FORM, LOCAL, 45 if wide else 20, 0x800, 0, 0, 33, crc, short, short, len(label), len(extra)) + label + extra)
        first = self.at
        for x in parts:
            self._put(x)
        self.entries.append((label, crc, size, start, wide))
        return first

    def close(self) -> None:
        begin = self.at
        for label, crc, size, start, wide in self.entries:
            far = wide or start >= FULL32
            extra = struct.pack("<2H3Q", 1, 24, size, size, start) if far else b""
            short = FULL32 if far else size
            self._put(struct.pack(CENTRAL_FORM, CENTRAL, 45, 45 if far else 20, 0x800, 0, 0, 33, crc, short, short, len(label), len(extra), 0, 0, 0, 0, FULL32 if far else start) + label + extra)
        size, n = self.at - begin, len(self.entries)
        if self.zip64 or begin >= FULL32 or n >= FULL16:
            at = self.at
            self._put(struct.pack(END64_FORM, END64, 44, 45, 45, 0, 0, n, n, size, begin))
            self._put(struct.pack("<4sIQI", LOCATOR64, 0, at, 1))
            n, size, begin = FULL16, FULL32, FULL32
        self._put(struct.pack(END_FORM, END, 0, 0, min(n, FULL16), min(n, FULL16), size, begin, 0))

    def _put(self, data: bytes) -> None:
        self.out.write(data)
        self.at += len(data)


def members(source, size: int) -> dict[str, tuple[int, int]]:
    """Name to (offset of the first data byte, length) of each stored member, from the central directory alone plus one short read for each local header."""

    def at(start: int, n: int) -> bytes:
        source.seek(start)
        return source.read(n)

    tail_at = max(0, size - 65_557)
    tail = at(tail_at, size - tail_at)
    k = tail.rfind(END)
    while k >= 0 and k + 22 + struct.unpack_from("<H", tail, k + 20)[0] != len(tail):
        k = tail.rfind(END, 0, k)
    if k < 0:
        raise ValueError("no ZIP end record")
    n, length, begin = struct.unpack_from("<H2I", tail, k + 10)
    if FULL16 == n or FULL32 in (length, begin):
        mark, _, end64, _ = struct.unpack("<4sIQI", at(tail_at + k - 20, 20))
        if mark == LOCATOR64:
            _, _, _, _, _, _, _, n, length, begin = struct.unpack(END64_FORM, at(end64, 56))
    table, p, found = at(begin, length), 0, {}
    for _ in range(n):
        sig, _, _, _, how, _, _, _, packed, plain, ln, le, lc, _, _, _, start = struct.unpack_from(CENTRAL_FORM, table, p)
        if sig != CENTRAL:
            raise ValueError("broken central directory")
        name, extra = table[p + 46 : p + 46 + ln].decode(), table[p + 46 + ln : p + 46 + ln + le]
        p += 46 + ln + le + lc
        q = 0
        while q + 4 <= len(extra):
            tag, width = struct.unpack_from("<2H", extra, q)
            if tag == 1:
                wide = iter(struct.unpack_from(f"<{width // 8}Q", extra, q + 4))
                plain = next(wide) if plain == FULL32 else plain
                packed = next(wide) if packed == FULL32 else packed
                start = next(wide) if start == FULL32 else start
            q += 4 + width
        if how:
            continue  # a packed member can't be range-read
        ln, le = struct.unpack("<2H", at(start + 26, 4))
        found[name] = (start + 30 + ln + le, packed)
    return found


def read_index(source, size: int) -> list[tuple[str, int, int, str]]:
    """(id, absolute offset, length, type) of each record of a package."""
    spots = members(source, size)
    start, n = spots[INDEX_MEMBER]
    source.seek(start)
    base = spots[WARC_MEMBER][0]
    out = []
    for line in source.read(n).decode().splitlines():
        name, offset, length, kind = line.split(" ")
        out.append((name, base + int(offset), int(length), kind))
    return out


def range_read(source, spans: list[tuple[int, int]]) -> Iterator[bytes]:
    """The bytes of ascending (offset, length) spans; near spans share one read of at most JOIN_MOST bytes (or one record)."""
    k = 0
    while k < len(spans):
        first, end, j = spans[k][0], sum(spans[k]), k + 1
        while j < len(spans) and spans[j][0] - end <= JOIN_GAP and sum(spans[j]) - first <= JOIN_MOST:
            end, j = sum(spans[j]), j + 1
        source.seek(first)
        block = source.read(end - first)
        for start, n in spans[k:j]:
            yield block[start - first : start - first + n]
        k = j


def assign_records(pages: DataFrame, least: int = 0) -> DataFrame:
    """Each page with ``refers_to``, the page that holds its payload (null: it holds it itself)."""
    pages = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html")).withColumns({"bytes": F.octet_length("html"), "digest": F.sha1(F.col("html").cast("binary"))})
    keepers = pages.where(F.col("bytes") >= least).groupBy("digest").agg(F.max("page_id").alias("keeper"), F.count("*").alias("copies")).where("copies > 1").drop("copies")
    return pages.join(keepers, "digest", "left").select("page_id", "url", "html", F.expr("if(page_id < keeper or (page_id is null and keeper is not null), keeper, null)").alias("refers_to"))


def write_packages(records: DataFrame, folder: str, package_bytes: int = PACKAGE_BYTES, zip64: bool = False) -> DataFrame:
    """Write (page_id, url, html, refers_to) rows; returns the committed package paths."""

    def run(batches):
        state = {"parts": [], "index": [], "at": 0}

        def flush() -> list[str]:
            path = f"{folder}/{uuid.uuid4().hex}.zip"
            fs, place = file_system(path)
            fs.create_dir(place.rsplit("/", 1)[0], recursive=True)
            with fs.open_output_stream(place) as out:
                zipped = PackageWriter(out, zip64)
                zipped.member(WARC_MEMBER, state["parts"])
                zipped.member(INDEX_MEMBER, ["".join(state["index"]).encode()])
                zipped.close()
            state.update(parts=[], index=[], at=0)
            return [path]

        paths = []
        for batch in batches:
            for page_id, url, html, refers in zip(*(batch.column(c) for c in ("page_id", "url", "html", "refers_to")), strict=True):
                page_id, refers, payload = page_id.as_py(), refers.as_py(), (html.as_py() or "").encode()
                kind = "response" if refers is None else "revisit"
                raw = warc_record(kind, page_id, url.as_py(), payload, payload_digest(payload), refers)
                state["index"].append(f"{'' if page_id is None else page_id} {state['at']} {len(raw)} {kind}\n")
                state["parts"].append(raw)
                state["at"] += len(raw)
                if state["at"] >= package_bytes:
                    paths += flush()
        if state["parts"]:
            paths += flush()
        yield pa.RecordBatch.from_arrays([pa.array(paths, pa.string())], names=["path"])

    return written(records.select("page_id", "url", "html", "refers_to").mapInArrow(run, "path string"), "packages")


def read_packages(packages: DataFrame) -> DataFrame:
    """A row for each record: payloads are checked against their digest on the way."""

    def run(batches):
        for batch in batches:
            for path in batch.column("path").to_pylist():
                fs, place = file_system(path)
                with fs.open_input_file(place) as source:
                    index = read_index(source, source.size())
                    rows = []
                    for (name, _, _, kind), raw in zip(index, range_read(source, [(a, n) for _, a, n, _ in index]), strict=True):
                        fields, body = parse_record(raw)
                        digest = fields["warc-payload-digest"].removeprefix("sha1:")
                        if kind == "response" and payload_digest(body) != digest:
                            raise ValueError(f"{path}: record {name} doesn't match its digest")
                        refers = fields.get("warc-refers-to", "").removeprefix("<urn:page:").rstrip(">")
                        rows.append((int(name) if name else None, fields["warc-target-uri"], int(fields["warc-payload-length"]), digest, kind, int(refers) if refers else None))
                        if len(rows) >= 4096:
                            yield _batch(rows)
                            rows = []
                    yield _batch(rows)

    return packages.mapInArrow(run, READ_SCHEMA)


def _batch(rows) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64()]
    names = [x.split(" ")[0] for x in READ_SCHEMA.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate(kinds)], names=names)


def round_trip(spark: SparkSession, pages: DataFrame, least: int = 0, package_bytes: int = PACKAGE_BYTES) -> DataFrame:
    packages = write_packages(assign_records(pages, least), table_path(spark, "warc"), package_bytes)
    n = packages.count()
    return read_packages(packages.repartition(max(1, n), "path") if n else packages)
