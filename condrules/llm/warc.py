"""WARC archives with a two-level capture index.

*Writing.*  Payload digests are grouped without the payloads; of equal ones the
record of the largest page is written in full and the others as revisits of it.
Every task writes one archive of gzip members, one per record, into the shared
folder under a name of its own, so a repeated task cannot damage another's file,
and hands on one index entry per record.  Entries are written before they are
used: what a lost attempt wrote is never referred to.

*Index.*  Entries are range-partitioned and sorted by reversed-host URL key (a
host that holds a third of all pages is cut by path and page).  Each partition is
a file of compressed blocks of ``BLOCK_LINES`` entries.  The sparse directory has
one row per block: its first and last key, file, offset and length.

*Reading.*  ``lookup`` routes wanted keys to index files by their bounds, finds
blocks by binary search in that file's part of the directory, reads these byte
ranges and then the records' byte ranges.  ``read_all`` walks all blocks.  A block
is read by one task, and blocks are spread over all tasks.

The folder's file system is reached through ``pyarrow.fs`` from its URI.

Defined results: a null payload is written as an empty one; a null URL as
``about:blank``; a null ``page_id`` has a record id without number and is a
revisit wherever an equal payload has a number; repeated rows of one page are
records each, and both in full if theirs is the largest page; an empty table
gives no archive, an empty index and an empty result; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import json
import uuid
import zlib
from bisect import bisect_left
from collections.abc import Iterator
from urllib.parse import quote, urlsplit

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from condrules.llm.common import materialise, shared_path, small_batches, trimmed

#: Payloads below this many bytes are never revisits.
LEAST_SHARED = 1000
BLOCK_LINES = 512
#: A new archive is begun beyond this many bytes.
ARCHIVE_BYTES = 1 << 30
LEVEL = 1
CAPTURED = "2024-01-01T00:00:00Z"

_NO_ID = -(1 << 63)


# ---- keys and records -------------------------------------------------------


def url_key(url: str | None) -> str:
    """Sort key of a URL: host labels from the right, then path and query."""
    if not url:
        return ")"
    try:
        parts = urlsplit(url.strip())
        host = parts.hostname or ""
        port = parts.port
    except ValueError:
        return ")" + url.strip()
    key = ",".join(reversed(host.split("."))) + (f":{port}" if port not in (None, 80, 443) else "")
    return f"{key}){parts.path or '/'}" + (f"?{parts.query}" if parts.query else "")


def _member(data: bytes) -> bytes:
    packer = zlib.compressobj(LEVEL, zlib.DEFLATED, 31)
    return packer.compress(data) + packer.flush()


def _fields(first: str, fields: list[tuple[str, str]]) -> bytes:
    return (first + "\r\n" + "".join(f"{k}: {v}\r\n" for k, v in fields) + "\r\n").encode()


def _record_id(page_id: int | None) -> str:
    return f"<urn:x-page:{'' if page_id is None else page_id}>"


def build_record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None, revisit: bool) -> bytes:
    """One WARC record; a revisit has the HTTP header of the full answer only."""
    http = _fields(
        "HTTP/1.1 200 OK", [("Content-Type", "text/html; charset=utf-8"), ("Content-Length", str(len(payload)))]
    )
    digest = "sha1:" + base64.b32encode(hashlib.sha1(payload).digest()).decode()
    block = http if revisit else http + payload
    fields = [
        ("WARC-Type", "revisit" if revisit else "response"),
        ("WARC-Record-ID", _record_id(page_id)),
        ("WARC-Date", CAPTURED),
        ("WARC-Target-URI", quote(url or "about:blank", safe="!#$%&'()*+,/:;=?@[]~-._")),
        ("WARC-Payload-Digest", digest),
    ]
    if revisit:
        fields += [
            ("WARC-Refers-To", _record_id(refers_to)),
            ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"),
        ]
    fields += [("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(block)))]
    return _fields("WARC/1.1", fields) + block + b"\r\n\r\n"


def _head(data: bytes, start: int = 0) -> tuple[dict[str, str], int]:
    end = data.index(b"\r\n\r\n", start)
    lines = data[start:end].decode().split("\r\n")[1:]
    return {k.lower(): v for k, _, v in (x.partition(": ") for x in lines)}, end + 4


def _page_of(record_id: str) -> int | None:
    number = record_id.rpartition(":")[2].rstrip(">")
    return int(number) if number else None


def parse_record(data: bytes) -> dict:
    """Fields of one record; the payload of a response is checked by its digest."""
    fields, at = _head(data)
    http, body = _head(data, at)
    stated = base64.b32decode(fields["warc-payload-digest"].removeprefix("sha1:")).hex()
    kind = fields["warc-type"]
    payload = None
    if kind == "response":
        payload = data[body : at + int(fields["content-length"])]
        if hashlib.sha1(payload).hexdigest() != stated or len(payload) != int(http["content-length"]):
            raise ValueError(f"record {fields['warc-record-id']} is damaged")
    return {
        "page_id": _page_of(fields["warc-record-id"]),
        "url": fields["warc-target-uri"],
        "payload_bytes": int(http["content-length"]),
        "payload_digest": stated,
        "record_type": kind,
        "refers_to": _page_of(fields["warc-refers-to"]) if kind == "revisit" else None,
        "payload": payload,
    }


# ---- writing ----------------------------------------------------------------

_ENTRY = pa.schema(
    [("key", pa.string()), ("page_id", pa.int64()), ("file", pa.string()), ("offset", pa.int64()), ("length", pa.int64())]
)
_ENTRY_DDL = "key string, page_id long, file string, offset long, length long"


class _Archive:
    """One archive being written; entries wait until the file is closed."""

    def __init__(self, folder: str):
        fs, root = pafs.FileSystem.from_uri(folder)
        fs.create_dir(root, recursive=True)
        self.name = f"{uuid.uuid4().hex}.warc.gz"
        self.out = fs.open_output_stream(f"{root}/{self.name}", compression=None)
        self.at = 0
        self.entries: list[tuple] = []
        body = b"software: condrules\r\nformat: WARC File Format 1.1\r\n"
        self._put(
            _fields(
                "WARC/1.1",
                [("WARC-Type", "warcinfo"), ("WARC-Record-ID", f"<urn:uuid:{uuid.uuid4()}>"), ("WARC-Date", CAPTURED),
                 ("Content-Type", "application/warc-fields"), ("Content-Length", str(len(body)))],
            ) + body + b"\r\n\r\n"
        )

    def _put(self, record: bytes) -> tuple[int, int]:
        data = _member(record)
        self.out.write(data)
        start, self.at = self.at, self.at + len(data)
        return start, len(data)

    def add(self, page_id, url, payload: bytes, refers_to, revisit: bool) -> None:
        place = self._put(build_record(page_id, url, payload, refers_to, revisit))
        self.entries.append((url_key(url), page_id, self.name, *place))

    def close(self) -> pa.RecordBatch:
        self.out.close()
        columns = zip(*self.entries) if self.entries else [[]] * 5
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, _ENTRY.types)], schema=_ENTRY)


def _payloads(pages: DataFrame) -> DataFrame:
    return small_batches(pages).select(
        F.coalesce(F.col("page_id").cast("long"), F.lit(_NO_ID)).alias("k"),
        F.col("url").cast("string").alias("url"),
        F.coalesce("html", F.lit("")).alias("html"),
    ).withColumn("digest", F.unhex(F.sha1(F.col("html").cast("binary"))))


def write_archives(pages: DataFrame, folder: str) -> DataFrame:
    """Write all records; the capture entries, already stored."""
    known = _payloads(pages)
    shared = known.where(F.octet_length("html") >= LEAST_SHARED).select("k", "digest")
    heads = shared.groupBy("digest").agg(F.max("k").alias("head"), F.min("k").alias("tail")).where("head > tail")
    revisits = shared.join(heads.select("digest", "head"), "digest").where("k < head").distinct()
    records = known.join(revisits, ["k", "digest"], "left").select("k", "url", "html", "head")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        archive = None
        for batch in batches:
            for k, url, page, head in zip(*(batch.column(i) for i in range(4))):
                archive = archive or _Archive(folder)
                k, head = k.as_py(), head.as_py()
                payload = page.as_buffer().to_pybytes() if len(page.as_py()) else b""
                archive.add(None if k == _NO_ID else k, url.as_py(), payload, head, head is not None)
                if archive.at >= ARCHIVE_BYTES:
                    yield archive.close()
                    archive = None
        if archive:
            yield archive.close()

    return materialise(records.mapInArrow(trimmed(run), _ENTRY_DDL), "captures")


_DIRECTORY = pa.schema(
    [("first", pa.string()), ("last", pa.string()), ("index", pa.string()), ("offset", pa.int64()), ("length", pa.int64()),
     ("n", pa.int64())]
)
_DIRECTORY_DDL = "first string, last string, index string, offset long, length long, n long"


def write_index(entries: DataFrame, folder: str) -> DataFrame:
    """Write sorted entries as compressed blocks; the sparse directory, stored."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out, name, at, rows, waiting = None, f"{uuid.uuid4().hex}.cdx", 0, [], []

        def block() -> None:
            nonlocal out, at
            if out is None:
                fs, root = pafs.FileSystem.from_uri(folder)
                fs.create_dir(root, recursive=True)
                out = fs.open_output_stream(f"{root}/{name}", compression=None)
            data = _member("\n".join(json.dumps(list(e)) for e in waiting).encode())
            out.write(data)
            rows.append((waiting[0][0], waiting[-1][0], name, at, len(data), len(waiting)))
            at += len(data)
            waiting.clear()

        for batch in batches:
            for entry in zip(*(batch.column(i).to_pylist() for i in range(5))):
                waiting.append(entry)
                if len(waiting) == BLOCK_LINES:
                    block()
        if waiting:
            block()
        if out is not None:
            out.close()
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), _DIRECTORY.types)], schema=_DIRECTORY)

    order = ["key", "page_id"]
    ranged = entries.repartitionByRange(*order).sortWithinPartitions(*order)
    return materialise(ranged.mapInArrow(trimmed(run), _DIRECTORY_DDL), "directory")


# ---- reading ----------------------------------------------------------------


class _Files:
    """Byte ranges of files of a folder; handles stay open for a task."""

    def __init__(self, folder: str):
        self.fs, self.root = pafs.FileSystem.from_uri(folder)
        self.open: dict[str, pa.NativeFile] = {}

    def read(self, name: str, offset: int, length: int) -> bytes:
        if name not in self.open:
            if len(self.open) >= 256:
                self.open.popitem()[1].close()
            self.open[name] = self.fs.open_input_file(f"{self.root}/{name}")
        return zlib.decompress(self.open[name].read_at(length, offset), 31)

    def entries(self, name: str, offset: int, length: int) -> list[list]:
        return [json.loads(line) for line in self.read(name, offset, length).split(b"\n")]


_CAPTURE = pa.schema(
    [("page_id", pa.int64()), ("url", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()),
     ("record_type", pa.string()), ("refers_to", pa.int64()), ("payload", pa.binary())]
)
_CAPTURE_DDL = (
    "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary"
)


def _captures(files: _Files, entries: list, schema: pa.Schema) -> pa.RecordBatch:
    rows = [parse_record(files.read(*e[2:5])) for e in sorted(entries, key=lambda e: (e[2], e[3]))]
    return pa.RecordBatch.from_arrays([pa.array([r[f.name] for r in rows], f.type) for f in schema], schema=schema)


class Captures:
    """Archives, index blocks and directory in one folder."""

    def __init__(self, spark: SparkSession, folder: str, directory: DataFrame):
        self.spark, self.folder, self.directory = spark, folder, directory

    @classmethod
    def write(cls, pages: DataFrame, folder: str | None = None) -> Captures:
        spark = pages.sparkSession
        folder = folder or shared_path(spark, "warc")
        return cls(spark, folder, write_index(write_archives(pages, folder), folder))

    def read_all(self, payloads: bool = False) -> DataFrame:
        """Every record, read through the index; payloads only where asked for."""
        folder = self.folder
        schema = _CAPTURE if payloads else _CAPTURE.remove(len(_CAPTURE) - 1)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            files = _Files(folder)
            for batch in batches:
                for where in zip(*(batch.column(i).to_pylist() for i in range(3))):
                    yield _captures(files, files.entries(*where), schema)

        spread = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        blocks = self.directory.select("index", "offset", "length").repartition(spread, "index", "offset")
        ddl = _CAPTURE_DDL if payloads else _CAPTURE_DDL.rpartition(", ")[0]
        return blocks.mapInArrow(trimmed(run), ddl)

    def lookup(self, wanted: DataFrame, column: str = "url") -> DataFrame:
        """Records of the wanted URLs (compared by key), with payloads.

        The bounds of the index files, one row per file, go to the driver; the
        directory does not.
        """
        bounds = self.directory.groupBy("index").agg(F.min("first").alias("first"), F.max("last").alias("last"))
        files = sorted((r["last"], r["first"], r["index"]) for r in bounds.collect())
        lasts = [f[0] for f in files]

        def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                keys, names = [], []
                for url in batch.column(0).to_pylist():
                    key = url_key(url)
                    i = bisect_left(lasts, key)
                    while i < len(files) and files[i][1] <= key:
                        keys.append(key)
                        names.append(files[i][2])
                        i += 1
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.string()), pa.array(names, pa.string())], names=["key", "index"])

        folder = self.folder

        def search(asked: pa.Table, blocks: pa.Table) -> pa.Table:
            keys = sorted(set(asked.column("key").to_pylist()))
            rows = sorted(zip(*(blocks.column(c).to_pylist() for c in ("last", "first", "index", "offset", "length"))))
            ends, source, batches = [r[0] for r in rows], _Files(folder), []
            at: dict[int, set[str]] = {}
            for key in keys:
                i = bisect_left(ends, key)
                while i < len(rows) and rows[i][1] <= key:
                    at.setdefault(i, set()).add(key)
                    i += 1
            for i, names in at.items():
                found = [e for e in source.entries(*rows[i][2:5]) if e[0] in names]
                batches.append(_captures(source, found, _CAPTURE))
            return pa.Table.from_batches(batches, _CAPTURE)

        routed = wanted.select(F.col(column).cast("string")).mapInArrow(trimmed(route), "key string, index string").distinct()
        return routed.groupBy("index").cogroup(self.directory.groupBy("index")).applyInArrow(search, _CAPTURE_DDL)
