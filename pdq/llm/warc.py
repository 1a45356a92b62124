"""WARC records in ZIP-packaged archives: writing, the ZIP and ZIP64 directories, and range reads without extraction.

An archive is a ZIP file whose members are stored, not compressed: `archive/data.warc.gz`, each record a gzip member of its own, and
`indexes/index.cdxj`, a line for each record with its offset and length. A reader parses the end record (and, where the file or a member needs it,
the ZIP64 end record and extra fields), finds the members in the central directory, and reads only the byte ranges it wants. Files are
reached by pyarrow's file systems, so archives may lie wherever a URI of theirs leads. As many tasks read as the bytes of the records ask for.

Null and empty html is an empty payload, a null url is written as urn:none. Characters of a url beyond printable ASCII are written as the percent-codes of their
UTF-8 bytes; a percent sign stays, as the url may be coded already. A null page_id is written as such, may revisit, and is never revisited; rows that
share a page_id have a record each. An empty table has no archive and no record.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import io
import json
import struct as S
import uuid
import zipfile
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import prepare, shared_dir, struct, table, written

# Fixed values of the formats
END, END64, LOCATOR64, CENTRAL, LOCAL = b"PK\x05\x06", b"PK\x06\x06", b"PK\x06\x07", b"PK\x01\x02", b"PK\x03\x04"
FULL32, FULL16 = 0xFFFFFFFF, 0xFFFF
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATA, INDEX = "archive/data.warc.gz", "indexes/index.cdxj"
DATE = "2024-01-01T00:00:00Z"

#: A payload shorter than this is never a revisit; bytes of packed records that one archive and one range read hold.
LEAST_REVISIT, ARCHIVE_BYTES, RANGE_BYTES = 1000, 64 << 20, 1 << 20
#: Revisits are broadcast up to so many rows, joined by a shuffle beyond.
MOST_BROADCAST = 100_000
#: Tasks of one stage of a reader.
MOST_TASKS = 200_000


@dataclass
class Member:
    name: str
    method: int
    size: int
    stored: int
    header: int


def _filesystem(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri)


def _at(f, start: int, n: int) -> bytes:
    f.seek(start)
    out = f.read(n)
    if len(out) != n:
        raise ValueError("the archive ends too soon")
    return out


def members(f, size: int) -> list[Member]:
    """What the central directory lists; f: a seekable file of that size."""
    tail_at = max(0, size - (22 + FULL16))
    tail = _at(f, tail_at, size - tail_at)
    end = tail.rfind(END)
    while end >= 0 and (len(tail) - end < 22 or end + 22 + S.unpack_from("<H", tail, end + 20)[0] != len(tail)):
        end = tail.rfind(END, 0, end)
    if end < 0:
        raise ValueError("not a ZIP archive")
    count, length, start = S.unpack_from("<HII", tail, end + 10)
    locator = tail_at + end - 20
    if locator >= 0 and (found := _at(f, locator, 20))[:4] == LOCATOR64:
        record = _at(f, S.unpack_from("<Q", found, 8)[0], 56)
        if record[:4] != END64:
            raise ValueError("the ZIP64 end record is missing")
        count, length, start = S.unpack_from("<QQQ", record, 32)
    directory, at, out = _at(f, start, length), 0, []
    for _ in range(count):
        if directory[at : at + 4] != CENTRAL:
            raise ValueError("the central directory is damaged")
        flags, method = S.unpack_from("<HH", directory, at + 8)
        stored, plain, n_name, n_extra, n_comment = S.unpack_from("<IIHHH", directory, at + 20)
        header = S.unpack_from("<I", directory, at + 42)[0]
        name = directory[at + 46 : at + 46 + n_name].decode("utf-8" if flags & 0x800 else "cp437")
        extra, k = directory[at + 46 + n_name : at + 46 + n_name + n_extra], 0
        while k + 4 <= len(extra):
            kind, n = S.unpack_from("<HH", extra, k)
            if kind == 1:  # ZIP64: only the fields that are full above, in this order
                wide = iter(S.unpack_from(f"<{n // 8}Q", extra, k + 4))
                plain, stored, header = (next(wide) if v == FULL32 else v for v in (plain, stored, header))
            k += 4 + n
        out.append(Member(name, method, plain, stored, header))
        at += 46 + n_name + n_extra + n_comment
    return out


def data_start(f, member: Member) -> int:
    """Where a stored member's bytes begin; its local header has extra fields of its own."""
    head = _at(f, member.header, 30)
    if head[:4] != LOCAL or member.method != zipfile.ZIP_STORED:
        raise ValueError(f"{member.name} is not a stored member")
    return member.header + 30 + sum(S.unpack_from("<HH", head, 26))


def record_id(page_id) -> str:
    return f"<urn:page:{'null' if page_id is None else page_id}>"


def page_of(record: str | None) -> int | None:
    text = (record or "").strip("<>").rpartition(":")[2]
    return int(text) if text.lstrip("-").isdigit() else None


def target_uri(url: str | None) -> str:
    return "".join(chr(b) if 0x20 < b < 0x7F else f"%{b:02X}" for b in url.encode("utf-8", "surrogatepass")) if url else "urn:none"


def record(page_id, url: str | None, payload: bytes, refers_to: int | None, revisit: bool) -> bytes:
    digest = "sha1:" + base64.b32encode(hashlib.sha1(payload).digest()).decode()
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    target = target_uri(url)
    fields = [("WARC-Type", "revisit" if revisit else "response"), ("WARC-Record-ID", record_id(page_id)), ("WARC-Date", DATE), ("WARC-Target-URI", target), ("WARC-Payload-Digest", digest)]
    fields += [("WARC-Profile", REVISIT_PROFILE), ("WARC-Refers-To", record_id(refers_to))] if revisit else []
    fields += [("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(block)))]
    return ("WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in fields) + "\r\n").encode() + block + b"\r\n\r\n"


def parse(raw: bytes) -> tuple[dict[str, str], dict[str, str], bytes]:
    """Header fields of a record, those of its HTTP message, and the payload."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    version, *lines = head.decode("utf-8").split("\r\n")
    if not version.startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = dict(x.split(": ", 1) for x in lines)
    block = rest[: int(fields["Content-Length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    return fields, {k.lower(): v for k, v in (x.split(": ", 1) for x in http.decode("latin-1").split("\r\n")[1:])}, payload


class Packager:
    """Collects records and writes archives of about ARCHIVE_BYTES each; a name is used once, so a task that runs again leaves no mixture."""

    def __init__(self, folder: str, zip64: bool = False, limit: int = ARCHIVE_BYTES):
        self.fs, self.folder = _filesystem(folder)
        self.zip64, self.limit, self.made = zip64, limit, []
        self._clear()

    def _clear(self):
        self.data, self.index = io.BytesIO(), []

    def add(self, raw: bytes, page_id) -> None:
        packed = gzip.compress(raw, 4, mtime=0)
        self.index.append(json.dumps({"page": page_id, "offset": self.data.tell(), "length": len(packed)}))
        self.data.write(packed)
        if self.data.tell() >= self.limit:
            self.close()

    def close(self) -> None:
        if not self.index:
            return
        path = f"{self.folder}/{uuid.uuid4().hex}.zip"
        self.fs.create_dir(self.folder, recursive=True)
        with self.fs.open_output_stream(path) as out, zipfile.ZipFile(out, "w", zipfile.ZIP_STORED) as z:
            for name, data in ((DATA, self.data.getbuffer()), (INDEX, "\n".join(self.index).encode())):
                with z.open(zipfile.ZipInfo(name, (2024, 1, 1, 0, 0, 0)), "w", force_zip64=self.zip64) as m:
                    m.write(data)
        self.made.append((path, len(self.index)))
        self._clear()


def revisits(pages: DataFrame, least: int = LEAST_REVISIT) -> DataFrame:
    """(page_id, digest, refers_to) of the records that revisit another: equal payloads of at least `least` bytes, not the largest page_id.

    Repeats of the largest page_id itself stay responses; a null page_id is smaller than any. Only digests of repeated payloads are joined, never payloads.
    """
    keys = pages.filter(F.octet_length("html") >= least).select("page_id", F.sha1("html").alias("digest"))
    largest = keys.groupBy("digest").agg(F.max("page_id").alias("refers_to"), F.count("*").alias("n")).filter("n > 1 and refers_to is not null").drop("n")
    return keys.join(largest, "digest").filter(~F.col("page_id").eqNullSafe(F.col("refers_to"))).distinct()


def write(pages: DataFrame, folder: str, zip64: bool = False) -> DataFrame:
    """Writes all pages (page_id, url, html) into archives under the folder's URI; returns the archives (path, records), once all are written."""
    prepare(pages.sparkSession)
    known = written(revisits(pages), "revisits")
    known = F.broadcast(known) if known.count() <= MOST_BROADCAST else known
    pages = pages.select("page_id", "url", "html", F.when(F.octet_length("html") >= LEAST_REVISIT, F.sha1("html")).alias("digest"))
    joined = pages.join(known.withColumnRenamed("page_id", "__page"), (pages["page_id"].eqNullSafe(F.col("__page"))) & (pages["digest"] == known["digest"]), "left")
    joined = joined.select("page_id", "url", "html", "refers_to")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = Packager(folder, zip64)
        for batch in batches:
            for page_id, url, html, refers in zip(*(batch.column(i) for i in range(4)), strict=True):
                raw = record(page_id.as_py(), url.as_py(), (html.as_py() or "").encode(), refers.as_py(), refers.is_valid)
                out.add(raw, page_id.as_py())
        out.close()
        if out.made:
            yield pa.RecordBatch.from_pydict({"path": [p for p, _ in out.made], "records": [n for _, n in out.made]}, schema=pa.schema([("path", pa.string()), ("records", pa.int64())]))

    return written(joined.mapInArrow(run, "path string, records bigint"), "archives")


READ = [("page_id", "bigint"), ("payload_bytes", "bigint"), ("payload_digest", "string"), ("record_type", "string"), ("refers_to", "bigint"), ("url", "string")]


def ranges(archives: DataFrame, folder: str, size: int = RANGE_BYTES) -> DataFrame:
    """(path, start, length, sizes) of runs of whole records, from the archives' directories and indexes alone; sizes: the bytes of each record."""
    kind = pa.schema([("path", pa.string()), ("start", pa.int64()), ("length", pa.int64()), ("sizes", pa.list_(pa.int64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, _ = _filesystem(folder)
        for batch in batches:
            for path in batch.column(0).to_pylist():
                rows = []
                with store.open_input_file(path) as f:
                    found = {m.name: m for m in members(f, f.size())}
                    start, index = data_start(f, found[DATA]), _at(f, data_start(f, found[INDEX]), found[INDEX].size)
                    for line in index.splitlines():
                        at = json.loads(line)
                        if not rows or rows[-1][1] >= size:
                            rows.append([start + at["offset"], 0, []])
                        rows[-1][1] += at["length"]
                        rows[-1][2].append(at["length"])
                yield pa.RecordBatch.from_pydict({"path": [path] * len(rows), "start": [r[0] for r in rows], "length": [r[1] for r in rows], "sizes": [r[2] for r in rows]}, schema=kind)

    n = max(1, min(archives.count(), MOST_TASKS))  # a given number: partitions of a few rows would be put together
    return archives.select("path").repartition(n).mapInArrow(run, "path string, start bigint, length bigint, sizes array<bigint>")


def read(archives: DataFrame, folder: str, payload: bool = False, size: int = RANGE_BYTES) -> DataFrame:
    """A row for each record of the archives (path): READ, and with payload=True the payload's text, null for a revisit. A task reads about `size` bytes."""
    spec = READ + ([("html", "string")] if payload else [])
    spread = written(ranges(archives, folder, size), "ranges")
    n = max(1, min(-(-(spread.agg(F.sum("length")).first()[0] or 0) // size), MOST_TASKS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, _ = _filesystem(folder)
        for batch in batches:
            for path, start, length, sizes in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                with store.open_input_file(path) as f:
                    packed, rows, at = memoryview(_at(f, start, length)), [], 0
                for one in sizes:
                    fields, http, body = parse(zlib.decompress(packed[at : at + one], 31))
                    at += one
                    digest = base64.b32decode(fields["WARC-Payload-Digest"].removeprefix("sha1:")).hex()
                    revisit = fields["WARC-Type"] == "revisit"
                    if not revisit and hashlib.sha1(body).hexdigest() != digest:
                        raise ValueError(f"damaged payload of {fields['WARC-Record-ID']}")
                    rows.append((page_of(fields["WARC-Record-ID"]), int(http["content-length"]), digest, fields["WARC-Type"], page_of(fields.get("WARC-Refers-To")), fields["WARC-Target-URI"], None if revisit else body.decode("utf-8", "replace")))
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.int64() if t == "bigint" else pa.string()) for i, (_, t) in enumerate(spec)], [n for n, _ in spec])

    return spread.repartition(int(n)).mapInArrow(run, struct(spec))


def op1_warc_archives(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    folder = f"{shared_dir(spark)}/pdq-warc-{uuid.uuid4().hex}"
    return read(write(pages, folder), folder).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


OP1_SQL = """
WITH p AS (SELECT page_id, strlen(coalesce(html, '')) AS b, sha1(coalesce(html, '')) AS d FROM pages),
m AS (SELECT d, max(page_id) AS top FROM p WHERE b >= 1000 GROUP BY d)
SELECT page_id, b::BIGINT AS payload_bytes, p.d AS payload_digest,
  CASE WHEN b >= 1000 AND page_id IS DISTINCT FROM top AND top IS NOT NULL THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN b >= 1000 AND page_id IS DISTINCT FROM top THEN top END AS refers_to
FROM p LEFT JOIN m ON p.d = m.d
"""
