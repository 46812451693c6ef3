"""Training-order materialisation of token ids.

Documents become sequences of ``length`` ids; a keyed Feistel permutation with cycle walking gives each sequence its slot of the
training order, a bijection on 0..N-1 that needs no sort and no table.  Slots are cut into shards of ``shard_slots``; one range
partition writes one shard, each slot at a fixed stride, so that reading is sequential and resumes at any slot with one seek.

Ids are little-endian, 2 bytes while the vocabulary fits and 4 otherwise.  The last sequence of a document is padded.  Shards are written under a
temporary name and moved into place, so a task that runs again replaces its shard with the same bytes.

Defined results: a null or empty text has no sequences; repeated rows are separate documents; an empty table gives no shards; other
columns play no part.
"""

from __future__ import annotations

import hashlib
import json
import re
import uuid
from collections.abc import Iterator
from dataclasses import asdict, dataclass
from functools import partial

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe_replay import WHITE, blocks, merge_table
from .census import bundle, unbundle
from .shared import file_system
from .textbytes import U64, mix

ROUNDS = 6


def encoded_schema(width: int) -> str:
    """Ids are kept as one column for each of their bytes: leading bytes repeat much and compress by themselves."""
    return ENCODED + "".join(f", byte_{k} binary" for k in range(width))


PLACE_DOCS = 4096
SHARD_BYTES, MANY_SHARDS = (16 << 20, 256 << 20), 1 << 16
LONG_RUN = 1 << 15
LONG_SPACE = re.compile(f"[{WHITE}]{{{LONG_RUN}}}")
#: A pattern that looks ahead only at the end of a run of white space, and the same where every run before a word is one character long.
LOOKING = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
PLAIN = LOOKING.replace(r"|\s+(?!\S)", "")
RUN = re.compile(f"[{WHITE}]{{2}}")
RUN_END = re.compile(f"(?<=[{WHITE}])(?=[{WHITE}][^{WHITE}])")
ENCODED = "part int, first long, doc_id long, n_tokens long, n_sequences long"
PLACED = "shard int, head binary, data binary"
HEAD = (np.uint32, np.int64, np.uint8, np.uint32, np.uint32)
INDEX = "slot long, shard int, offset long, doc_id long, piece long, n_tokens long, ids_sha256 string"


class Feistel:
    """Keyed permutation of 0..n-1."""

    def __init__(self, n: int, key: int):
        self.n = n
        self.half = max(1, (max(n - 1, 1).bit_length() + 1) // 2)
        self.mask = U64((1 << self.half) - 1)
        self.keys = [U64(int.from_bytes(hashlib.sha256(f"{key}/{r}".encode()).digest()[:8], "little")) for r in range(ROUNDS)]

    def _once(self, x: np.ndarray, keys: list) -> np.ndarray:
        left, right = x >> U64(self.half), x & self.mask
        for k in keys:
            left, right = right, left ^ (mix(right ^ k) & self.mask)
        return right << U64(self.half) | left  # halves swapped, so that the same rounds with keys reversed undo it

    def _walk(self, x: np.ndarray, keys: list) -> np.ndarray:
        out = self._once(x.astype(U64), keys)
        while len(outside := np.flatnonzero(out >= U64(self.n))):
            out[outside] = self._once(out[outside], keys)
        return out.astype(np.int64)

    def slot(self, index: np.ndarray) -> np.ndarray:
        return self._walk(index, self.keys)

    def index(self, slot: np.ndarray) -> np.ndarray:
        return self._walk(slot, self.keys[::-1])


@dataclass(frozen=True)
class Manifest:
    sequences: int
    length: int
    width: int
    shard_slots: int
    key: int
    pad: int

    @property
    def stride(self) -> int:
        return self.length * self.width

    @property
    def shards(self) -> int:
        return -(-self.sequences // self.shard_slots)


class Library:
    """Ids by the tokenizer library, which this operator only needs ids from.

    Without a lookahead its pattern engine need not go back; runs of white space are then cut here, before their last character, where a match ends anyway.
    """

    def __init__(self, path: str, pattern: str):
        import tiktoken

        self.table = merge_table(path, pattern)
        self.cuts_runs = pattern == LOOKING
        self.library = tiktoken.Encoding("ranks", pat_str=PLAIN if self.cuts_runs else pattern, mergeable_ranks=self.table.ranks, special_tokens={})

    def encode(self, text: str | None) -> np.ndarray:
        if not text:
            return np.zeros(0, np.uint32)
        if len(text) >= LONG_RUN and (LONG_SPACE.search(text) or max(map(len, text.split()), default=0) >= LONG_RUN):
            return np.frombuffer(self.table.encode([text])[0], "<u4")  # the library's pattern engine gives up on runs of a million characters
        if self.cuts_runs and RUN.search(text):
            return np.concatenate([self.library.encode_to_numpy(x) for x in RUN_END.split(text)])
        return self.library.encode_to_numpy(text)


_LIBRARY: dict[tuple[str, str], Library] = {}


def _encode(batches: Iterator[pa.RecordBatch], path: str, pattern: str, length: int, width: int) -> Iterator[pa.RecordBatch]:
    from pyspark import TaskContext

    if (path, pattern) not in _LIBRARY:
        _LIBRARY[path, pattern] = Library(path, pattern)
    encode = _LIBRARY[path, pattern].encode
    part, first = TaskContext.get().partitionId(), 0
    for batch in batches:
        for start, texts in blocks(batch.column(1)):
            ids = list(map(encode, texts))
            tokens = np.fromiter(map(len, ids), np.int64, len(ids))
            planes = np.concatenate(ids).astype(f"<u{width}").view(np.uint8).reshape(-1, width) if len(ids) else np.zeros((0, width), np.uint8)
            offsets = pa.py_buffer(np.r_[0, np.cumsum(tokens)].astype(np.int32))
            n = -(-tokens // length)
            ends = first + np.cumsum(n)
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.full(len(ids), part, np.int32)), pa.array(ends - n), batch.column(0).slice(start, len(texts)), pa.array(tokens), pa.array(n), *[pa.Array.from_buffers(pa.binary(), len(ids), [None, offsets, pa.py_buffer(np.ascontiguousarray(planes[:, k]))]) for k in range(width)]],
                ["part", "first", "doc_id", "n_tokens", "n_sequences", *[f"byte_{k}" for k in range(width)]],
            )
            first = int(ends[-1])


def _count_ids(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[pa.RecordBatch]:
    """(id, n) of one partition."""
    counts = np.zeros(1 << 16, np.int64)
    for batch in batches:
        flat = sum(np.frombuffer(b"".join(batch.column(k).to_pylist()), np.uint8).astype(np.int64) << 8 * k for k in range(width))
        found = np.bincount(flat)
        counts = np.pad(counts, (0, max(0, len(found) - len(counts))))
        counts[: len(found)] += found
    ids = np.flatnonzero(counts)
    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(counts[ids])], ["id", "n"])


def by_frequency(encoded: DataFrame, width: int, vocabulary: int) -> np.ndarray:
    """Ids from the most to the least frequent; as many as the vocabulary has.  Frequent ids share their leading bytes then."""
    rows = encoded.select(*[f"byte_{k}" for k in range(width)]).mapInArrow(partial(_count_ids, width=width), "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).collect()
    counts = np.zeros(max(vocabulary, 1), np.int64)
    for r in rows:
        counts[r["id"]] = r["n"]
    return np.argsort(-counts, kind="stable").astype(f"<u{width}")


def _place(batches: Iterator[pa.RecordBatch], m: Manifest, ranked: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Cuts documents into sequences and packs those of one shard together: a row for each shard and block of documents.

    On the way ids are replaced by their frequency ranks (``ranked``: the ids by rank), which pack better.
    """
    ranks = np.empty(len(ranked), f"<u{m.width}")
    ranks[ranked] = np.arange(len(ranked))
    order = Feistel(m.sequences, m.key)
    pad = ranks[m.pad]
    squeeze = zstandard.ZstdCompressor(level=3)
    for batch in batches:
        first, n, tokens = (batch.column(i).to_numpy() for i in (0, 2, 3))
        named = batch.column(1).is_valid().to_numpy(zero_copy_only=False)
        docs = batch.column(1).fill_null(0).to_numpy(zero_copy_only=False)
        for low in range(0, len(n), PLACE_DOCS):
            count = n[low : low + PLACE_DOCS]
            row = np.repeat(np.arange(low, low + len(count)), count)
            piece = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
            slot = order.slot(first[row] + piece)
            flat = sum(np.frombuffer(b"".join(batch.column(4 + k).slice(low, len(count)).to_pylist()), np.uint8).astype(np.int64) << 8 * k for k in range(m.width))
            own = tokens[low : low + len(count)]
            matrix = np.full(len(row) * m.length, pad, f"<u{m.width}")
            ends = np.cumsum(count) * m.length
            place = np.repeat(ends - count * m.length - (np.cumsum(own) - own), own) + np.arange(len(flat))
            matrix[place] = ranks[flat]
            matrix = matrix.reshape(-1, m.length)
            shard = slot // m.shard_slots
            by = np.argsort(shard, kind="stable")
            cuts = np.flatnonzero(np.diff(shard[by], prepend=-1))
            groups = np.split(by, cuts[1:])
            columns = (slot % m.shard_slots, docs[row], named[row], piece, np.minimum(m.length, tokens[row] - piece * m.length))
            heads = [bundle([c[g].astype(t) for c, t in zip(columns, HEAD, strict=True)]) for g in groups]
            planes = [np.ascontiguousarray(matrix[g].reshape(-1, 1).view(np.uint8).T).tobytes() for g in groups]
            yield pa.RecordBatch.from_arrays([pa.array(shard[by][cuts].astype(np.int32)), pa.array(heads, pa.binary()), pa.array([squeeze.compress(x) for x in planes], pa.binary())], ["shard", "head", "data"])


def shard_path(root: str, shard: int) -> str:
    return f"{root}/shard-{shard:08d}.bin"


def _write(batches: Iterator[pa.RecordBatch], folder: str, m: Manifest, ranked: np.ndarray) -> Iterator[pa.RecordBatch]:
    """One shard after another; a shard's rows are put in slot order in memory (``shard_slots`` of them) and written at once."""
    fs, root = file_system(folder)
    fs.create_dir(root)
    open_blob = zstandard.ZstdDecompressor()

    def finish(shard: int, rows: list[dict]) -> pa.RecordBatch:
        slot, docs, named, piece, tokens = (np.concatenate(c) for c in zip(*(unbundle(r["head"], list(HEAD)) for r in rows), strict=True))
        slot = slot.astype(np.int64)
        by = np.argsort(slot)
        data = np.concatenate([np.ascontiguousarray(np.frombuffer(open_blob.decompress(r["data"]), np.uint8).reshape(m.width, -1).T).view(f"<u{m.width}").reshape(-1, m.length) for r in rows])[by]
        data = ranked[data]
        temporary = f"{root}/.{uuid.uuid4().hex}"
        with fs.open_output_stream(temporary, compression=None) as out:
            out.write(data.tobytes())
        fs.move(temporary, shard_path(root, shard))
        slot = slot[by]
        return pa.RecordBatch.from_arrays(
            [pa.array(slot + shard * m.shard_slots), pa.array(np.full(len(slot), shard, np.int32)), pa.array(slot * m.stride), pa.array(docs[by], mask=named[by] == 0), pa.array(piece[by].astype(np.int64)), pa.array(tokens[by].astype(np.int64)), pa.array([hashlib.sha256(x.tobytes()).hexdigest() for x in data])],
            ["slot", "shard", "offset", "doc_id", "piece", "n_tokens", "ids_sha256"],
        )

    shard, rows = -1, []
    for batch in batches:
        for r in batch.to_pylist():
            if r["shard"] != shard and rows:
                yield finish(shard, rows)
                rows = []
            shard = r["shard"]
            rows.append(r)
    if rows:
        yield finish(shard, rows)


def materialise(docs: DataFrame, folder: str, path: str, pattern: str, length: int = 128, key: int = 1, shard_bytes: int | None = None, pad: int = 0) -> DataFrame:
    """Writes shards and ``manifest.json`` under ``folder`` as the returned index (slot, shard, offset, doc_id, piece, n_tokens, ids_sha256) is computed.

    Shards have ``shard_bytes``, or grow with the corpus within ``SHARD_BYTES``.  The ids are written once as a table; its parts are numbered in input order, and only one count per part comes to the driver.
    """
    spark = docs.sparkSession
    width = 2 if len(merge_table(path, pattern).spelling) <= 1 << 16 else 4
    plain = docs.select(F.col("doc_id").cast("long"), "text")
    plain.mapInArrow(partial(_encode, path=path, pattern=pattern, length=length, width=width), encoded_schema(width)).write.mode("overwrite").option("compression", "zstd").option("parquet.compression.codec.zstd.level", "6").parquet(f"{folder}/encoded")
    encoded = spark.read.schema(encoded_schema(width)).parquet(f"{folder}/encoded")
    counts = encoded.groupBy("part").agg(F.sum("n_sequences").alias("n")).orderBy("part").collect()
    total, base = 0, []
    for r in counts:
        base.append((r["part"], total))
        total += r["n"]
    shard_bytes = shard_bytes or min(max(total * length * width // MANY_SHARDS, SHARD_BYTES[0]), SHARD_BYTES[1])
    m = Manifest(total, length, width, max(1, shard_bytes // (length * width)), key, pad)
    fs, root = file_system(folder)
    fs.create_dir(root)
    with fs.open_output_stream(f"{root}/manifest.json", compression=None) as f:
        f.write(json.dumps(asdict(m)).encode())
    offsets = spark.createDataFrame(base, "part int, base long")
    placed = encoded.join(F.broadcast(offsets), "part").select((F.col("base") + F.col("first")).alias("first"), "doc_id", "n_sequences", "n_tokens", *[f"byte_{k}" for k in range(width)]).where("n_sequences > 0")
    ranked = by_frequency(encoded, width, max(pad + 1, len(merge_table(path, pattern).spelling)))
    ranged = placed.mapInArrow(partial(_place, m=m, ranked=ranked), PLACED).repartitionById(max(1, m.shards), F.col("shard"))
    return ranged.mapInArrow(partial(_write, folder=f"{folder}/shards", m=m, ranked=ranked), INDEX)


def read_slots(folder: str, start: int = 0, count: int | None = None) -> Iterator[np.ndarray]:
    """Sequences in training order from slot ``start``: one seek, then sequential reads."""
    fs, root = file_system(folder)
    with fs.open_input_file(f"{root}/manifest.json") as f:
        m = Manifest(**json.loads(f.read()))
    slot, end = start, m.sequences if count is None else min(m.sequences, start + count)
    while slot < end:
        shard = slot // m.shard_slots
        with fs.open_input_file(shard_path(f"{root}/shards", shard)) as f:
            f.seek(slot % m.shard_slots * m.stride)
            while slot < end and slot // m.shard_slots == shard:
                yield np.frombuffer(f.read(m.stride), f"<u{m.width}")
                slot += 1


def shard_table(spark: SparkSession, folder: str) -> DataFrame:
    """(path, length) of the shards as Spark lists them."""
    return spark.read.format("binaryFile").load(f"{folder}/shards").select("path", "length")
