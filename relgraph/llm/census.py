"""Corpus-wide questions about content keys, asked and answered in packed form.

Many text operators ask, for every seed of every document, whether the same content stands elsewhere.  One shuffled row
per seed would cost more than the text itself, so a *chunk* (documents with one hash of their id, some MB of text) sorts
its distinct 64-bit keys, cuts them into buckets by their leading bits and ships one delta-coded blob per bucket.  The
bucket task sees all chunks' blobs, answers a bit per key, and the answers return to the chunk, which derives the same
sorted keys again and reads them off.

* No key is hot: within a chunk it is one entry however often it occurs, so a passage that stands in a third of all
  documents costs one entry per chunk.  Buckets are even because keys are mixed hashes.
* The text is shuffled once, by chunk; later rounds name the same exchange, which Spark reuses.
* Nothing is collected to the driver but one row with the corpus size.  Lost executors only cost recomputation.

Chunks grow from 4 to 64 MB with the corpus, so that blobs stay worth packing at 100 TB.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401  (as pa.compute)
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textbytes import flat, give_back

CHUNK_BYTES = (4 << 20, 64 << 20)
BUCKET_BYTES = 16 << 20
REPLY = "chunk long, round int, bucket int, bits binary"
REPLY_ARROW = pa.schema([("chunk", pa.int64()), ("round", pa.int32()), ("bucket", pa.int32()), ("bits", pa.binary())])
ASK = "bucket int, chunk long, keys binary, extra binary"
ASK_ARROW = pa.schema([("bucket", pa.int32()), ("chunk", pa.int64()), ("keys", pa.binary()), ("extra", pa.binary())])


@dataclass(frozen=True)
class Layout:
    """How many chunks of text and buckets of keys there are."""

    chunks: int
    buckets: int


def layout(docs: DataFrame, text: str, chunk_bytes: tuple[int, int] = CHUNK_BYTES) -> Layout:
    total = docs.agg(F.sum(F.octet_length(text))).first()[0] or 0
    size = min(max(total // 2048, chunk_bytes[0]), chunk_bytes[1])
    return Layout(int(total // size + 1), int(total // BUCKET_BYTES + 1))


def chunked(docs: DataFrame, doc_id: str, text: str, plan: Layout, carry: tuple[str, ...] = ()) -> DataFrame:
    """(chunk, doc_id, tie, text, carry): the one exchange of the text.  ``tie`` orders rows that share an id."""
    more = [F.struct(*[F.col(c) for c in carry]).alias("carry")] if carry else []
    return docs.select(
        F.pmod(F.xxhash64(F.col(doc_id)), F.lit(plan.chunks)).alias("chunk"), F.col(doc_id).cast("long").alias("doc_id"), F.xxhash64(F.col(text), *more).alias("tie"), F.col(text).alias("text"), *more
    ).repartition("chunk")


@dataclass
class Chunk:
    """One chunk in a fixed order of rows, whatever order the shuffle delivered."""

    number: int
    ids: pa.Array
    order_ids: np.ndarray
    texts: pa.Array
    buf: np.ndarray
    off: np.ndarray
    carry: pa.Array | None = None

    @classmethod
    def of(cls, table: pa.Table) -> Chunk:
        ids = table["doc_id"].combine_chunks()
        plain = ids.fill_null(np.iinfo(np.int64).min).to_numpy(zero_copy_only=False)
        order = pa.array(np.lexsort((table["tie"].to_numpy(), plain)))
        texts = table["text"].combine_chunks().take(order)
        buf, off = flat(texts)
        carry = table["carry"].combine_chunks().take(order) if "carry" in table.column_names else None
        return cls(table["chunk"][0].as_py(), ids.take(order), plain[order.to_numpy()], texts, buf[off[0] : off[-1]], off - off[0], carry)


def per_chunk(text: DataFrame, answers: DataFrame | None, work: Callable[[Chunk, dict[int, pa.Table]], Iterator[pa.Table] | pa.Table], schema: str) -> DataFrame:
    """Runs ``work(chunk, answers by round)`` on every chunk."""

    def tidy(chunk: Chunk, known: dict[int, pa.Table]) -> pa.Table:
        give_back()
        return work(chunk, known)

    if answers is None:
        return text.groupBy("chunk").applyInArrow(lambda t: tidy(Chunk.of(t), {}), schema)

    def joined(left: pa.Table, right: pa.Table) -> pa.Table:
        rounds = right["round"].to_numpy()
        return tidy(Chunk.of(left), {int(r): right.filter(pa.array(rounds == r)) for r in np.unique(rounds)})

    return text.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(joined, schema)


def squeeze(values: np.ndarray) -> bytes:
    """Byte planes under a fast entropy coder: leading zero bytes cost nothing."""
    return zstandard.ZstdCompressor(level=1).compress(np.ascontiguousarray(values.view(np.uint8).reshape(len(values), -1).T).tobytes()) if len(values) else b""


def expand(blob: bytes, dtype) -> np.ndarray:
    if not blob:
        return np.zeros(0, dtype)
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), np.uint8)
    return np.ascontiguousarray(planes.reshape(np.dtype(dtype).itemsize, -1).T).view(dtype).reshape(-1)


def buckets_of(keys: np.ndarray, buckets: int) -> np.ndarray:
    """Bucket edges in sorted ``keys``: bucket b is ``edges[b]:edges[b+1]``."""
    return np.searchsorted(((keys >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32), np.arange(buckets + 1))


def ask(chunk: int, keys: np.ndarray, extra: dict[str, np.ndarray], plan_buckets: int, keep_bits: int = 64) -> pa.Table:
    """Blobs of sorted, distinct ``keys`` with columns beside them; ``keep_bits`` < 64 when a false yes does no harm."""
    edges = buckets_of(keys, plan_buckets)
    shipped = keys >> np.uint64(64 - keep_bits)
    rows: list[tuple] = []
    for b in np.flatnonzero(np.diff(edges)):
        part = slice(edges[b], edges[b + 1])
        steps = shipped[part].copy()
        steps[1:] -= shipped[part][:-1]
        rows.append((int(b), chunk, squeeze(steps), bundle([v[part] for v in extra.values()])))
    return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True) if rows else [[]] * 4, ASK_ARROW.types, strict=True)], schema=ASK_ARROW)


def bundle(columns: list[np.ndarray]) -> bytes:
    blobs = [squeeze(np.ascontiguousarray(v)) for v in columns]
    return np.array([len(x) for x in blobs], np.int32).tobytes() + b"".join(blobs)


def unbundle(data: bytes, dtypes: list) -> list[np.ndarray]:
    out, at = [], 4 * len(dtypes)
    for size, dtype in zip(np.frombuffer(data[:at], np.int32), dtypes, strict=True):
        out.append(expand(data[at : at + size], dtype))
        at += size
    return out


def remember(asked: pa.Table, chunk: int, state: bytes) -> pa.Table:
    """Adds a note of the chunk to itself, which comes back with the answers (bucket -1)."""
    note = pa.Table.from_arrays([pa.array(x, t) for x, t in zip(([-1 - chunk % (1 << 30)], [chunk], [b""], [state]), ASK_ARROW.types, strict=True)], schema=ASK_ARROW)
    return pa.concat_tables([asked, note])


def recall(reply: pa.Table | None) -> bytes:
    if reply is None:
        return b""
    i = pa.compute.index(reply["bucket"], -1).as_py()
    return reply["bits"][i].as_py() if i >= 0 else b""


def answered(asked: DataFrame, round_no: int, dtypes: list, decide: Callable[..., np.ndarray]) -> DataFrame:
    """Bucket tasks.  ``decide(keys, chunk numbers, *columns)`` gets all entries of a bucket and returns booleans or small codes."""

    def work(table: pa.Table) -> pa.Table:
        if table["bucket"][0].as_py() < 0:
            n = table.num_rows
            return pa.Table.from_arrays([table["chunk"].combine_chunks(), pa.array([round_no] * n, pa.int32()), pa.array([-1] * n, pa.int32()), table["extra"].combine_chunks()], schema=REPLY_ARROW)
        keys, owners, columns = [], [], [[] for _ in dtypes]
        for blob, extra, chunk in zip(table["keys"], table["extra"], table["chunk"], strict=True):
            k = np.cumsum(expand(blob.as_py(), np.uint64), dtype=np.uint64)
            keys.append(k)
            owners.append(np.full(len(k), chunk.as_py(), np.int64))
            for c, values in zip(columns, unbundle(extra.as_py(), dtypes), strict=True):
                c.append(values)
        verdict = decide(np.concatenate(keys), np.concatenate(owners), *[np.concatenate(c) for c in columns]).astype(np.uint8)
        ends = np.cumsum([len(k) for k in keys])
        bits = [zstandard.ZstdCompressor(level=1).compress(np.packbits(((v[:, None] >> np.arange(2, dtype=np.uint8)) & 1).T, axis=1).tobytes()) for v in np.split(verdict, ends[:-1])]
        n = table.num_rows
        return pa.Table.from_arrays([table["chunk"].combine_chunks(), pa.array([round_no] * n, pa.int32()), table["bucket"].combine_chunks(), pa.array(bits, pa.binary())], schema=REPLY_ARROW)

    return asked.groupBy("bucket").applyInArrow(work, REPLY)


def read_answers(reply: pa.Table | None, keys: np.ndarray, plan_buckets: int) -> np.ndarray:
    """The verdict (0..3) for each of the chunk's sorted ``keys``."""
    out = np.zeros(len(keys), np.uint8)
    if reply is None:
        return out
    edges = buckets_of(keys, plan_buckets)
    for b, blob in zip(reply["bucket"].to_pylist(), reply["bits"].to_pylist(), strict=True):
        if b < 0:
            continue
        n = edges[b + 1] - edges[b]
        planes = np.unpackbits(np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), np.uint8).reshape(2, -1), axis=1)[:, :n]
        out[edges[b] : edges[b + 1]] = planes[0] | planes[1] << 1
    return out


def elsewhere(keys: np.ndarray, owners: np.ndarray) -> np.ndarray:
    """Whether another chunk has the key (each chunk sends a key once)."""
    _, back, counts = np.unique(keys, return_inverse=True, return_counts=True)
    return counts[back] > 1
