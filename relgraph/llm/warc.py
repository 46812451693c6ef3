"""WARC archives with a two-level capture index.

Writing: one gzip member per record; the first page (smallest id) of each distinct payload is a ``response``, the others are
``revisit`` records that refer to it.  Every record's file, offset and length become a capture line.

Index: capture lines are range-partitioned and sorted by reversed-host URL key, cut into compressed blocks of ``BLOCK_LINES`` lines, and a
sparse directory keeps each block's first and last key, file, offset and length.  A lookup binary-searches the directory, reads the
blocks it names by range, binary-searches their lines, and reads the records by range.  ``lookup`` does so for a table of URLs: tasks
with a range of keys read that range of the directory, and the blocks found are dealt out anew, so a key that a third of all captures
share is as many tasks as it has blocks.

Only responses carry their html to the writer, dealt by payload and page, so copies of one payload do not meet in one task; revisits are
written from a table without html.

Archives are files in a folder that all executors share.  A task that runs again writes new files under new names; the table of
captures names the files of the attempt that counted, so lost executors leave at most unused files.

Defined results: payloads under ``dedup_bytes`` are all responses; a null html is an empty payload; a null url gives the key ``-``; pages that share id and payload are all responses; a null
page_id takes part as the largest; an empty table gives an empty archive.
"""

from __future__ import annotations

import base64
import bisect
import gzip
import hashlib
import json
import uuid
import zlib
from collections.abc import Iterator
from functools import partial
from urllib.parse import urlsplit

import pyarrow as pa
import pyarrow.dataset
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import file_system
from .textbytes import give_back

BLOCK_LINES = 3000
FILE_BYTES = 1 << 30
DATE = "2024-01-01T00:00:00Z"
LARGEST = (1 << 63) - 1
DIRECTORY = pa.schema([("first_key", pa.string()), ("last_key", pa.string()), ("file", pa.string()), ("offset", pa.int64()), ("length", pa.int64()), ("lines", pa.int64())])
CAPTURE = "urlkey string, page_id long, file string, offset long, length long"
BLOCK = "first_key string, last_key string, file string, offset long, length long, lines long"
HIT = "urlkey string, file string, offset long, length long"
BATCH_BYTES, BATCH_RECORDS = 8 << 20, 500
RECORD = "page_id long, url string, record_type string, refers_to long, payload_bytes long, payload_digest string, payload binary"


def url_key(url: str | None) -> str:
    """Host labels reversed and comma-joined, then ``)`` and the path and query, lower case; no scheme, user, default port, leading www or fragment."""
    if not url:
        return "-"
    try:
        parts = urlsplit(url if "://" in url else f"http://{url}")
        host, port = parts.hostname or "", parts.port
    except ValueError:
        return clean(url)
    host = host[4:] if host.startswith("www.") else host
    place = ",".join(reversed(host.split("."))) + (f":{port}" if port and port not in (80, 443) else "")
    return clean(f"{place}){parts.path or '/'}{'?' + parts.query if parts.query else ''}")


def clean(key: str) -> str:
    """Lower case, without what separates keys and lines in a block."""
    return key.lower().replace(" ", "%20").replace("\n", "%0a")


def digest_of(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_bytes(page_id: int | None, url: str | None, payload: bytes, size: int, digest: str, refers_to: int | None) -> bytes:
    """One record: WARC header, HTTP header, and for a response the payload."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode()
    body = http + (payload if refers_to is None else b"")
    fields = [
        ("WARC-Type", "response" if refers_to is None else "revisit"), ("WARC-Record-ID", f"<urn:page:{'' if page_id is None else page_id}>"), ("WARC-Date", DATE),
        ("WARC-Target-URI", (url or "").replace("\r", "%0D").replace("\n", "%0A")), ("WARC-Payload-Digest", f"sha1:{digest}"),
        ("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(body))),
    ]
    if refers_to is not None:
        fields[4:4] = [("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("WARC-Refers-To", f"<urn:page:{refers_to}>")]
    return ("WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in fields) + "\r\n").encode() + body + b"\r\n\r\n"


def parse_record(data: bytes) -> dict:
    head, _, rest = data.partition(b"\r\n\r\n")
    version, *lines = head.decode().split("\r\n")
    if not version.startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = dict(line.split(": ", 1) if ": " in line else (line.rstrip(":"), "") for line in lines)
    body = rest[: int(fields["Content-Length"])]
    http, _, payload = body.partition(b"\r\n\r\n")
    size = int(next(line.split(b":")[1] for line in http.split(b"\r\n") if line.lower().startswith(b"content-length:")))
    number = lambda x: int(x[len("<urn:page:") : -1]) if x and x != "<urn:page:>" else None
    kind = fields["WARC-Type"]
    if kind == "response" and (len(payload) != size or digest_of(payload) != fields["WARC-Payload-Digest"][5:]):
        raise ValueError(f"payload of {fields['WARC-Record-ID']} does not match its digest")
    return {
        "page_id": number(fields["WARC-Record-ID"]), "url": fields["WARC-Target-URI"], "record_type": kind, "refers_to": number(fields.get("WARC-Refers-To")),
        "payload_bytes": size, "payload_digest": fields["WARC-Payload-Digest"][5:], "payload": payload if kind == "response" else None,
    }


def _write_records(batches: Iterator[pa.RecordBatch], folder: str, file_bytes: int) -> Iterator[pa.RecordBatch]:
    """(page_id, url, html, payload_bytes, payload_digest, refers_to) rows become records; html is null in revisits."""
    fs, root = file_system(folder)
    fs.create_dir(root)
    name, out, offset = "", None, 0
    for batch in batches:
        rows: dict[str, list] = {"urlkey": [], "page_id": [], "file": [], "offset": [], "length": []}
        for values in zip(*(batch.column(i) for i in range(6)), strict=True):
            if out is None or offset >= file_bytes:
                if out is not None:
                    out.close()
                name, offset = f"{root}/{uuid.uuid4().hex}.warc.gz", 0
                out = fs.open_output_stream(name, compression=None)
            page, url, html, size, key, refers_to = (v.as_py() for v in values)
            member = gzip.compress(record_bytes(page, url, (html or "").encode(), size, base64.b32encode(bytes.fromhex(key)).decode(), refers_to), 5, mtime=0)
            out.write(member)
            for k, v in zip(rows, (url_key(url), page, name, offset, len(member)), strict=True):
                rows[k].append(v)
            offset += len(member)
        yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(rows.values(), (pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64()), strict=True)], list(rows))
    if out is not None:
        out.close()
    give_back()


def _write_blocks(batches: Iterator[pa.RecordBatch], folder: str, block_lines: int) -> Iterator[pa.RecordBatch]:
    fs, root = file_system(folder)
    fs.create_dir(root)
    name, out, offset, held, first, last = f"{root}/{uuid.uuid4().hex}.cdx.gz", None, 0, [], "", ""
    done: list[tuple] = []

    def flush():
        nonlocal out, offset
        if out is None:
            out = fs.open_output_stream(name, compression=None)
        member = gzip.compress("".join(held).encode(), 6, mtime=0)
        out.write(member)
        done.append((first, last, name, offset, len(member), len(held)))
        offset += len(member)
        held.clear()

    for batch in batches:
        for row in batch.to_pylist():
            if not held:
                first = row["urlkey"]
            last = row["urlkey"]
            held.append(f"{row['urlkey']} {json.dumps({k: row[k] for k in ('page_id', 'file', 'offset', 'length')})}\n")
            if len(held) >= block_lines:
                flush()
    if held:
        flush()
    if out is not None:
        out.close()
    yield pa.RecordBatch.from_arrays([pa.array([d[i] for d in done], t) for i, t in enumerate((pa.string(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.int64()))], ["first_key", "last_key", "file", "offset", "length", "lines"])


def write_archive(pages: DataFrame, folder: str, file_bytes: int = FILE_BYTES, block_lines: int = BLOCK_LINES, dedup_bytes: int = 0) -> str:
    """Writes records, captures, index blocks and directory under ``folder``; returns the directory's path."""
    spark = pages.sparkSession
    payload = F.coalesce(F.encode(F.col("html"), "utf-8"), F.lit("").cast("binary"))
    keyed = pages.select(
        F.col("page_id").cast("long").alias("page_id"), F.col("url").alias("url"), F.col("html").alias("html"), F.coalesce(F.col("page_id").cast("long"), F.lit(LARGEST)).alias("mine"),
        F.octet_length(payload).cast("long").alias("payload_bytes"), F.sha1(payload).alias("payload_key"),
    )
    big = F.col("payload_bytes") >= dedup_bytes
    owners = keyed.where(big).groupBy("payload_key").agg(F.min("mine").alias("owner"))
    none = F.lit(None).cast("long").alias("refers_to")
    columns = ("page_id", "url", "html", "payload_bytes", "payload_key")
    firsts = keyed.join(owners.select("payload_key", F.col("owner").alias("mine")), ["payload_key", "mine"]).select(*columns, none)
    copies = keyed.where(big).drop("html").join(owners, "payload_key").where("mine <> owner").select("page_id", "url", F.lit(None).cast("string").alias("html"), "payload_bytes", "payload_key", F.col("owner").alias("refers_to"))
    records = firsts.unionByName(copies)
    if dedup_bytes > 0:
        records = records.unionByName(keyed.where(~big).select(*columns, none))
    captures = records.mapInArrow(partial(_write_records, folder=f"{folder}/warc", file_bytes=file_bytes), CAPTURE)
    captures.write.mode("overwrite").parquet(f"{folder}/captures")
    captures = spark.read.schema(CAPTURE).parquet(f"{folder}/captures")
    # the page id spreads a key that many captures share over several ranges
    ranged = captures.repartitionByRange("urlkey", "page_id").sortWithinPartitions("urlkey", "page_id")
    directory = ranged.mapInArrow(partial(_write_blocks, folder=f"{folder}/cdx", block_lines=block_lines), BLOCK)
    directory.write.mode("overwrite").parquet(f"{folder}/directory")
    return f"{folder}/directory"


class RangeReader:
    """Range reads with a few files kept open."""

    def __init__(self, sample_uri: str, most: int = 32):
        self.fs, self.most, self.files = file_system(sample_uri)[0], most, {}

    def read(self, path: str, offset: int, length: int) -> bytes:
        f = self.files.pop(path, None) or self.fs.open_input_file(path)
        self.files[path] = f
        if len(self.files) > self.most:
            self.files.pop(next(iter(self.files))).close()
        return zlib.decompress(f.read_at(length, offset), 31)


def _lines(reader: RangeReader, file: str, offset: int, length: int) -> list[str]:
    return reader.read(file, offset, length).decode().split("\n")[:-1]


def _records(reader: RangeReader, lines: list[str], payloads: bool) -> Iterator[pa.RecordBatch]:
    """The records of capture lines, some MB at a time."""
    captures = [json.loads(line.split(" ", 1)[1]) for line in lines]
    captures.sort(key=lambda c: (c["file"], c["offset"]))  # sequential within each archive
    types = {"page_id": pa.int64(), "url": pa.string(), "record_type": pa.string(), "refers_to": pa.int64(), "payload_bytes": pa.int64(), "payload_digest": pa.string(), "payload": pa.binary()}
    rows, size = [], 0
    for i, c in enumerate(captures, 1):
        row = parse_record(reader.read(c["file"], c["offset"], c["length"]))
        if payloads:
            size += len(row["payload"] or b"")
        else:
            row["payload"] = None
        rows.append(row)
        if len(rows) >= BATCH_RECORDS or size >= BATCH_BYTES or i == len(captures):
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in types.items()], list(types))
            rows, size = [], 0


def _read_blocks(batches: Iterator[pa.RecordBatch], folder: str, payloads: bool) -> Iterator[pa.RecordBatch]:
    reader = RangeReader(folder)
    for batch in batches:
        for block in batch.to_pylist():
            yield from _records(reader, _lines(reader, block["file"], block["offset"], block["length"]), payloads)
    give_back()


def _dealt(blocks: DataFrame, n_blocks: int) -> DataFrame:
    """Blocks over as many tasks as there are, up to some thousands of blocks each."""
    return blocks.repartition(max(1, n_blocks // (n_blocks // 100_000 + 1)), F.col("file"), F.col("offset"))


def read_archive(spark: SparkSession, folder: str, payloads: bool = True) -> DataFrame:
    """All records, through the index: every block of the directory, then range reads."""
    blocks = spark.read.schema(BLOCK).parquet(f"{folder}/directory")
    return _dealt(blocks, blocks.count()).mapInArrow(partial(_read_blocks, folder=folder, payloads=payloads), RECORD)


def directory_rows(folder: str, low: str | None = None, high: str | None = None) -> list[dict]:
    """Blocks in key order, those that may hold keys from ``low`` to ``high``."""
    fs, root = file_system(f"{folder}/directory")
    rows = pyarrow.dataset.dataset(root, schema=DIRECTORY, filesystem=fs, format="parquet", exclude_invalid_files=True)
    wanted = None if low is None else (pyarrow.dataset.field("first_key") <= high) & (pyarrow.dataset.field("last_key") >= low)
    return rows.to_table(filter=wanted).sort_by([("first_key", "ascending"), ("last_key", "ascending"), ("file", "ascending"), ("offset", "ascending")]).to_pylist()


def _find_blocks(batches: Iterator[pa.RecordBatch], folder: str) -> Iterator[pa.RecordBatch]:
    """Sorted keys -> the blocks that may hold each, by binary search in this range of the directory."""
    for batch in batches:
        keys = batch.column(0).to_pylist()
        if not keys:
            continue
        rows = directory_rows(folder, min(keys), max(keys))
        first, last = [r["first_key"] for r in rows], [r["last_key"] for r in rows]
        hits = [(k, r["file"], r["offset"], r["length"]) for k in keys for r in rows[bisect.bisect_left(last, k) : bisect.bisect_right(first, k)]]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*hits, strict=True) if hits else [[]] * 4, (pa.string(), pa.string(), pa.int64(), pa.int64()), strict=True)], [x.split()[0] for x in HIT.split(", ")])


def _read_hits(batches: Iterator[pa.RecordBatch], folder: str, payloads: bool) -> Iterator[pa.RecordBatch]:
    """(key, block) rows, those of a block together -> records; a block is read once."""
    reader, now, lines, names, found = RangeReader(folder), None, [], [], []
    for batch in batches:
        for key, file, offset, length in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if (file, offset) != now:
                yield from _records(reader, found, payloads)
                now, lines, found = (file, offset), _lines(reader, file, offset, length), []
                names = [line.split(" ", 1)[0] for line in lines]
            found += lines[bisect.bisect_left(names, key) : bisect.bisect_right(names, key)]
    yield from _records(reader, found, payloads)
    give_back()


def lookup(spark: SparkSession, folder: str, urls: DataFrame, url: str = "url", payloads: bool = True) -> DataFrame:
    """The records of all captures of the given URLs (null ones have the key ``-``), each once, through the two-level index."""

    def keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([url_key(u) for u in batch.column(0).to_pylist()], pa.string())], ["urlkey"])

    wanted = urls.select(url).mapInArrow(keys, "urlkey string").distinct()
    hits = wanted.repartitionByRange("urlkey").sortWithinPartitions("urlkey").mapInArrow(partial(_find_blocks, folder=folder), HIT)
    n_blocks = spark.read.schema(BLOCK).parquet(f"{folder}/directory").count()
    return _dealt(hits, n_blocks).sortWithinPartitions("file", "offset", "urlkey").mapInArrow(partial(_read_hits, folder=folder, payloads=payloads), RECORD)


class CaptureIndex:
    """Point lookups on the driver or in a task: the sparse directory is held, blocks and records are read by range."""

    def __init__(self, folder: str):
        self.rows = directory_rows(folder)
        self.first, self.last = [r["first_key"] for r in self.rows], [r["last_key"] for r in self.rows]
        self.reader = RangeReader(folder)

    def captures(self, url: str) -> list[dict]:
        key, out = url_key(url), []
        for row in self.rows[bisect.bisect_left(self.last, key) : bisect.bisect_right(self.first, key)]:
            lines = _lines(self.reader, row["file"], row["offset"], row["length"])
            names = [line.split(" ", 1)[0] for line in lines]
            out += [json.loads(line.split(" ", 1)[1]) for line in lines[bisect.bisect_left(names, key) : bisect.bisect_right(names, key)]]
        return out

    def records(self, url: str) -> list[dict]:
        return [parse_record(self.reader.read(c["file"], c["offset"], c["length"])) for c in self.captures(url)]


def digest(spark: SparkSession, pages: DataFrame, folder: str) -> DataFrame:
    """Writes the archive, then looks every page's URL up in it."""
    write_archive(pages, folder)
    return lookup(spark, folder, pages, payloads=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
