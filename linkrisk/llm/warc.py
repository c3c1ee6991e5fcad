"""Legacy ARC archives to WARC, with revisit records for equal payloads, and WARC reading.

ARC files state their version in their first record; version 1 puts five fields on a record's header line, version 2 ten, the
declared length last. The converter follows the declared lengths and synthesises what WARC asks for: record identifiers,
ISO timestamps, record types and SHA-1 digests. WARC files are written through Spark, so they land on any file system.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from urllib.parse import quote

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkrisk.llm.common import cut, fresh_path

#: Fixed values of the two ARC versions' header lines and of WARC.
ARC_FIELDS = {
    1: ["URL", "IP-address", "Archive-date", "Content-type", "Archive-length"],
    2: ["URL", "IP-address", "Archive-date", "Content-type", "Result-code", "Checksum", "Location", "Offset", "Filename", "Archive-length"],
}
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
RECORD_END = "\r\n\r\n"
#: A payload that more than this share of all rows have is joined by broadcast; there can be no more of them than its inverse.
HOT_SHARE = 1 / 256
#: Bytes of records after which a WARC file is closed; a longer record has a file of its own. A file is read as a whole.
FILE_BYTES = 16_000_000
PAGE_SCHEMA = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, uri string, date string"


@dataclass
class ArcRecord:
    fields: dict[str, str]
    content: bytes


@dataclass
class WarcRecord:
    headers: dict[str, str]
    block: bytes = b""
    extra: dict[str, str] = field(default_factory=dict)


def write_arc(records: Iterable[tuple[str, bytes]], version: int, captured: str, name: str = "pages.arc") -> bytes:
    """An ARC file of (url, network document) records. White space and control characters in a URL are percent-encoded."""

    def line(url: str, kind: str, length: int, offset: int) -> bytes:
        values = {"URL": url, "IP-address": "0.0.0.0", "Archive-date": captured, "Content-type": kind, "Result-code": "200", "Checksum": "-", "Location": "-", "Offset": str(offset), "Filename": name, "Archive-length": str(length)}
        return (" ".join(values[f] for f in ARC_FIELDS[version]) + "\n").encode()

    about = (f"{version} 0 linkrisk\n" + " ".join(ARC_FIELDS[version]) + "\n").encode()
    out = [line(f"filedesc://{name}", "text/plain", len(about), 0), about]
    at = sum(map(len, out))
    for url, content in records:
        head = b"\n" + line(re.sub(r"[\x00-\x20\x7f]", lambda m: quote(m[0]), url) or "unknown:", "text/html", len(content), at + 1)
        out += [head, content]
        at += len(head) + len(content)
    return b"".join(out)


def read_arc(data: bytes) -> Iterator[ArcRecord]:
    """Records of an ARC file of either version, without the version block. A broken header line raises ValueError."""
    at, names = 0, None
    while at < len(data):
        if data[at : at + 1] in (b"\n", b"\r"):
            at += 1
            continue
        end = data.find(b"\n", at)
        head = data[at : len(data) if end < 0 else end].decode("utf-8", "surrogateescape").rstrip("\r")
        if names is None:
            length = head.rsplit(" ", 1)[-1]
            if not head.startswith("filedesc:") or not length.isdigit():
                raise ValueError(f"not an ARC file: {head[:80]!r}")
            about = data[end + 1 : end + 1 + int(length)].decode("utf-8", "replace").split("\n")
            version = int(about[0].split(" ")[0])
            if version not in ARC_FIELDS:
                raise ValueError(f"ARC version {version}")
            names = ARC_FIELDS[version]
            at = end + 1 + int(length)
            continue
        values = head.rsplit(" ", len(names) - 1)
        if len(values) != len(names) or not values[-1].isdigit():
            raise ValueError(f"broken ARC header: {head[:80]!r}")
        at = end + 1 + int(values[-1])
        if at > len(data):
            raise ValueError(f"ARC record cut short: {head[:80]!r}")
        yield ArcRecord(dict(zip(names, values, strict=True)), data[end + 1 : at])


def digest(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_id(page_id: int | None, *about: str) -> str:
    """A UUID of the custom kind (version 8) that carries the page's id."""
    n = 0 if page_id is None else page_id & (1 << 64) - 1
    head = int.from_bytes(hashlib.sha1("\n".join(about).encode("utf-8", "surrogateescape")).digest()[:6], "big")
    value = head << 80 | 8 << 76 | (2048 if page_id is None else n >> 62) << 64 | 2 << 62 | n & (1 << 62) - 1
    return f"<urn:uuid:{uuid.UUID(int=value)}>"


def page_of(identifier: str) -> int | None:
    value = uuid.UUID(identifier.strip("<>").removeprefix("urn:uuid:")).int
    top = value >> 64 & 4095
    n = (top & 3) << 62 | value & (1 << 62) - 1
    return None if top & 2048 else n - (1 << 64) if n >> 63 else n


def http_split(block: bytes) -> tuple[bytes, bytes]:
    """Header (with its empty line) and body; a block without a header is all body."""
    end = block.find(b"\r\n\r\n")
    return (block[: end + 4], block[end + 4 :]) if block.startswith(b"HTTP/") and end >= 0 else (b"", block)


def convert(arc: ArcRecord, page_id: int | None, refers_to: int | None = None, revisit: bool = False) -> WarcRecord:
    """The WARC equivalent of an ARC record; as a revisit it keeps the HTTP header and points to the earlier response."""
    d, uri = arc.fields["Archive-date"].ljust(14, "0"), arc.fields["URL"]
    date = f"{d[:4]}-{d[4:6]}-{d[6:8]}T{d[8:10]}:{d[10:12]}:{d[12:14]}Z"
    header, payload = http_split(arc.content)
    block = header if revisit else arc.content
    headers = {"WARC-Type": "revisit" if revisit else "response" if header else "resource", "WARC-Record-ID": record_id(page_id, uri, date), "WARC-Date": date, "WARC-Target-URI": uri, "WARC-IP-Address": arc.fields["IP-address"], "WARC-Payload-Digest": f"sha1:{digest(payload)}"}
    if revisit:
        headers |= {"WARC-Profile": REVISIT_PROFILE, "WARC-Refers-To": record_id(refers_to)}
    kind = "application/http;msgtype=response" if header else arc.fields["Content-type"]
    return WarcRecord(headers | {"WARC-Block-Digest": f"sha1:{digest(block)}", "Content-Type": kind, "Content-Length": str(len(block))}, block)


def serialise(r: WarcRecord) -> bytes:
    """A record without the two line ends that close it."""
    return ("WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in r.headers.items()) + "\r\n").encode("utf-8", "surrogateescape") + r.block


def read_warc(data: bytes) -> Iterator[WarcRecord]:
    at = 0
    while at < len(data):
        end = data.find(b"\r\n\r\n", at)
        lines = data[at:end].decode("utf-8", "surrogateescape").split("\r\n")
        if end < 0 or not lines[0].startswith("WARC/"):
            raise ValueError(f"not a WARC record: {data[at : at + 40]!r}")
        headers = dict(x.split(": ", 1) if ": " in x else (x.rstrip(":"), "") for x in lines[1:])
        start = end + 4
        at = start + int(headers["Content-Length"])
        if data[at : at + 4] != RECORD_END.encode():
            raise ValueError(f"WARC record cut short: {headers.get('WARC-Record-ID')}")
        yield WarcRecord(headers, data[start:at])
        at += 4


def mark_revisits(pages: DataFrame) -> DataFrame:
    """(page_id, url, html, keep): keep is the largest page_id with the same payload where several rows have it, else null.

    Payloads with very many rows (few by definition) are joined by broadcast, the others by a shuffle in which no key is
    large. Rows with equal page_id and payload are all responses if that id is the largest."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.coalesce("url", F.lit("")).alias("url"), F.coalesce("html", F.lit("")).alias("html"))
    rows = rows.withColumn("sha", F.unhex(F.sha1(F.col("html").cast("binary"))))
    groups = cut(rows.groupBy("sha").agg(F.count("*").alias("n"), F.max("page_id").alias("keep")).where("n > 1"), "payload-groups")
    total = rows.count()
    hot = groups.where(F.col("n") > F.lit(max(4, int(total * HOT_SHARE)))).select("sha", "keep")
    rest = groups.where(F.col("n") <= F.lit(max(4, int(total * HOT_SHARE)))).select("sha", "keep")
    usual = rows.join(F.broadcast(hot), "sha", "left_anti").join(rest, "sha", "left")
    return usual.unionByName(rows.join(F.broadcast(hot), "sha")).drop("sha")


def _rolled(rows: Iterator[tuple[int, list]], limit: int) -> Iterator[list]:
    """Runs of (size, row) whose sizes add up to the limit at most; a larger one alone."""
    held, size = [], 0
    for n, row in rows:
        if held and size + n > limit:
            yield held
            held, size = [], 0
        held.append(row)
        size += n
    if held:
        yield held


def write_warc(pages: DataFrame, path: str, captured: str = "20240101000000", file_bytes: int = FILE_BYTES) -> None:
    """A WARC record for each page (null html: empty), converted from ARC files of bounded size, versions in turn. Each WARC file
    comes from one ARC file, so pages of any size never add up in a task."""

    def pages_of(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, tuple]]:
        for b in batches:
            for d, url, html, keep in zip(*(b.column(i) for i in range(4)), strict=True):
                body = html.as_py().encode()
                content = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(body) + body
                yield len(content), (d.as_py(), url.as_py(), content, keep.as_py())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for i, some in enumerate(_rolled(pages_of(batches), file_bytes)):
            arc = read_arc(write_arc([(url, content) for _, url, content, _ in some], 1 + i % 2, captured))
            out = [serialise(convert(a, d, k, k is not None and k != d)) for a, (d, _, _, k) in zip(arc, some, strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array([RECORD_END.encode().join(out)], pa.binary())], ["records"])

    records = mark_revisits(pages).select("page_id", "url", "html", "keep").mapInArrow(run, "records binary")
    records.select(F.col("records").cast("string")).write.option("lineSep", RECORD_END).option("maxRecordsPerFile", 1).text(path)


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """One row per record of the WARC files below a path."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for content in b.column(0):
                out = []
                for r in read_warc(content.as_py()):
                    h = r.headers
                    header, body = http_split(r.block)
                    kind = h["WARC-Type"]
                    size = int(re.search(rb"(?i)\r\nContent-Length: *(\d+)", header)[1]) if kind == "revisit" else len(body)
                    out.append((page_of(h["WARC-Record-ID"]), size, h["WARC-Payload-Digest"].removeprefix("sha1:"), kind, page_of(h["WARC-Refers-To"]) if kind == "revisit" else None, h["WARC-Target-URI"], h["WARC-Date"]))
                    if kind != "revisit" and digest(body) != out[-1][2]:
                        raise ValueError(f"payload of {h['WARC-Record-ID']} does not match its digest")
                cols = list(zip(*out, strict=True)) or [()] * 7
                kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.string())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "uri", "date"])

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(run, PAGE_SCHEMA)


def convert_archives(arcs: DataFrame) -> DataFrame:
    """(uri, date, record_type, payload_digest, warc): every record of whole ARC files in a binary column `content`; a
    record's id comes from its place and date."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for content in b.column(0):
                out = []
                for arc in read_arc(content.as_py() or b""):
                    r = convert(arc, None)
                    h = r.headers
                    out.append((h["WARC-Target-URI"], h["WARC-Date"], h["WARC-Type"], h["WARC-Payload-Digest"], serialise(r) + RECORD_END.encode()))
                cols = list(zip(*out, strict=True)) or [()] * 5
                yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.string()) for c in cols[:4]), pa.array(cols[4], pa.binary())], ["uri", "date", "record_type", "payload_digest", "warc"])

    return arcs.select("content").mapInArrow(run, "uri string, date string, record_type string, payload_digest string, warc binary")


def archive_pages(pages: DataFrame) -> DataFrame:
    """Writes the pages' archives to the shared folder and reads them back; an empty table gives no rows."""
    spark = pages.sparkSession
    path = fresh_path(spark, "warc")
    write_warc(pages, path)
    return read_archives(spark, path)
