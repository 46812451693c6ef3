"""Byte-level BPE by merge replay over the vocabulary of the whole corpus.

1. Every partition collects the distinct words of its texts, some MB of text (a *chunk*) at a time, and ships them packed by hash bucket.
2. A bucket lays out the distinct pieces of its words once, whatever number of chunks sent them, as linked symbols.  An inverted index
   maps the rank of a mergeable pair to the positions where it stands; ranks are taken in ascending order and each replays its merge at all
   its positions at once, which touches only the two neighbours of each.  A merge may create a pair of lower rank (ranks belong to byte
   strings, not to pairs): later occurrences in the piece then wait until that pair is done, so every piece goes through exactly the
   merges it would alone.
3. The ids go back to the chunks, as a file for each partition in the shared folder, and texts are spelt from them.

A chunk that meets a word that was not sent (a plan that deals its rows anew on every run) replays it there, so results never depend on
how rows are dealt.  Every word is encoded once for the corpus; a word that stands everywhere costs one entry per chunk.

Defined results: a null text is empty and has no ids; special tokens are never recognised; other columns are untouched, and a column
whose name is that of a new one is an error.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import re
import zlib
from collections.abc import Iterable, Iterator
from functools import partial

import numpy as np
import pyarrow as pa
import pyarrow.fs
import pyarrow.parquet
import regex
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .census import expand, squeeze
from .shared import file_system, shared_folder
from .textbytes import U64, give_back

BLOCK_CHARS = 2 << 20
CHUNK_CHARS = 8 << 20
BUCKET_BYTES, MOST_BUCKETS = 16 << 20, 1 << 16
REPLAY_BYTES = 4 << 20
ASKED = "bucket int, part int, chunk int, words binary"
ASKED_ARROW = pa.schema([("bucket", pa.int32()), ("part", pa.int32()), ("chunk", pa.int32()), ("words", pa.binary())])
ANSWERED = "part int, chunk int, words binary, ids binary"
ANSWERED_ARROW = pa.schema([("part", pa.int32()), ("chunk", pa.int32()), ("words", pa.binary()), ("ids", pa.binary())])
#: Unicode White_Space, which \s means to the tokenizer library (fixed values).
WHITE = "\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
#: White space and the words it separates: no match of the tokenizer's pattern crosses these cuts.
COARSE = re.compile(f" ?[^{WHITE}]+|[{WHITE}]+(?![^{WHITE}])|[{WHITE}]+")


def ascending(parts: list[np.ndarray]) -> np.ndarray:
    """Distinct values in order."""
    out = np.concatenate(parts)
    out.sort()
    return out[np.r_[True, out[1:] != out[:-1]]]


class PairRanks:
    """(left id, right id) -> rank of the bytes they spell together, for arrays of pairs; linear probing in a table with much room."""

    EMPTY = U64((1 << 64) - 1)

    def __init__(self, pairs: dict[tuple[int, int], int]):
        bits = max(10, (8 * len(pairs)).bit_length())
        self.shift, self.mask = U64(64 - bits), np.int64((1 << bits) - 1)
        self.keys, self.rank = np.full(1 << bits, self.EMPTY, U64), np.full(1 << bits, -1, np.int32)
        todo = np.array([a << 32 | b for a, b in pairs], U64)
        value = np.fromiter(pairs.values(), np.int32, len(pairs))
        at = self._home(todo)
        while len(todo):
            free = np.flatnonzero(self.keys[at] == self.EMPTY)
            self.keys[at[free]], self.rank[at[free]] = todo[free], value[free]
            left = np.flatnonzero(self.keys[at] != todo)  # somebody else was or came first
            todo, value, at = todo[left], value[left], at[left] + 1 & self.mask

    def _home(self, keys: np.ndarray) -> np.ndarray:
        return ((keys * U64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def of(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Ranks, -1 where nothing merges; negative symbols merge with nothing."""
        keys = left.astype(U64) << U64(32) | right.astype(np.uint32)
        at = self._home(keys)
        found = self.keys[at]
        out = np.where(found == keys, self.rank[at], np.int32(-1))
        todo = np.flatnonzero((found != keys) & (found != self.EMPTY))
        at, keys = at[todo], keys[todo]
        while len(todo):
            at = at + 1 & self.mask
            found = self.keys[at]
            hit = found == keys
            out[todo[hit]] = self.rank[at[hit]]
            more = ~hit & (found != self.EMPTY)
            todo, at, keys = todo[more], at[more], keys[more]
        return np.where((left < 0) | (right < 0), np.int32(-1), out)


class MergeTable:
    """A rank file, and from each pair of ids the id it merges into."""

    def __init__(self, path: str, pattern: str):
        with open(path, "rb") as f:
            self.ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
        self.spelling: list[bytes] = [b""] * (max(self.ranks.values()) + 1)
        for piece, rank in self.ranks.items():
            self.spelling[rank] = piece
        self.letters = np.frombuffer(b"".join(self.spelling), np.uint8)
        self.letter_ends = np.cumsum([len(s) for s in self.spelling])
        self.narrow = len(self.spelling) <= 1 << 16
        self.single = np.array([self.ranks[bytes([b])] for b in range(256)], np.int32)
        pairs = {}
        for piece, rank in self.ranks.items():
            for i in range(1, len(piece)):
                a, b = self.ranks.get(piece[:i]), self.ranks.get(piece[i:])
                if a is not None and b is not None:
                    pairs[a, b] = rank
        self.pairs = PairRanks(pairs)
        self.of_bytes = np.array([[pairs.get((int(a), int(b)), -1) for b in self.single] for a in self.single], np.int32)
        self.fine = regex.compile(pattern.replace(r"[^\s", f"[^{WHITE}").replace(r"\s", f"[{WHITE}]").replace(r"\S", f"[^{WHITE}]"))

    def replay(self, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(ids, how many of each piece): merges in rank order over all pieces together."""
        sizes = np.fromiter(map(len, pieces), np.int64, len(pieces))
        raw = np.frombuffer(b"".join(pieces), np.uint8)
        owner = np.repeat(np.arange(len(pieces), dtype=np.int32), sizes + 1)
        ends = np.cumsum(sizes + 1) - 1  # a separator ends each piece
        symbol = np.full(len(owner), -1, np.int32)
        room = np.ones(len(owner), bool)
        room[ends] = False
        symbol[room] = self.single[raw]
        after, before = np.arange(1, len(owner) + 1, dtype=np.int32), np.arange(-1, len(owner) - 1, dtype=np.int32)
        rank_at = np.full(len(owner), -1, np.int32)  # of the pair that begins at a position
        both = np.flatnonzero(room[:-1] & room[1:])
        letters = np.zeros(len(owner), np.uint8)
        letters[room] = raw
        rank_at[both] = self.of_bytes[letters[both], letters[both + 1]]
        index: dict[int, list[np.ndarray]] = {}
        waiting: list[int] = []

        def note(at: np.ndarray, rank: np.ndarray) -> None:
            keep = rank >= 0
            at, rank = at[keep], rank[keep]
            if not len(at):
                return
            order = np.argsort(rank, kind="stable")
            rank = rank[order]
            cuts = np.flatnonzero(np.r_[True, rank[1:] != rank[:-1]])
            for r, places in zip(rank[cuts].tolist(), np.split(at[order], cuts[1:]), strict=True):
                if r in index:
                    index[r].append(places)
                else:
                    index[r] = [places]
                    heapq.heappush(waiting, r)

        note(both, rank_at[both])
        while waiting:
            rank = heapq.heappop(waiting)
            lists = index.pop(rank)
            at = lists[0] if len(lists) == 1 else ascending(lists)
            at = at[rank_at[at] == rank]
            if not len(at):
                continue
            at, later = self._now(rank, at, symbol, after, before, owner)
            if len(later):
                index[rank] = [later]
                heapq.heappush(waiting, rank)
            right = after[at]
            symbol[at], symbol[right], rank_at[right] = rank, -2, -1
            beyond = after[right]
            after[at] = beyond
            before[beyond] = at
            left = before[at]
            left = left[(left >= 0) & (symbol[left] >= 0)]
            touched = ascending([at, left]) if len(left) else at
            new = self.pairs.of(symbol[touched], symbol[after[touched]])
            rank_at[touched] = new
            note(touched, new)
        alive = symbol >= 0
        return symbol[alive], np.bincount(owner[alive], minlength=len(pieces))

    def _now(self, rank: int, at: np.ndarray, symbol: np.ndarray, after: np.ndarray, before: np.ndarray, owner: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which of the places of a pair (ascending) merge now, from left to right, and which wait for a pair of lower rank that comes first."""
        none = at[:0]
        if len(at) == 1:
            return at, none
        home = owner[at]
        again = home[1:] == home[:-1]
        if not again.any():
            return at, none
        overlap = np.r_[False, after[at[:-1]] == at[1:]]  # begins with what the place before ends with: of a run, every other one merges
        step = np.arange(len(at))
        at = at[(step - np.maximum.accumulate(np.where(overlap, 0, step))) % 2 == 0]
        home, right = owner[at], after[at]
        made = np.full(len(at), rank, np.int32)
        next_to = np.r_[False, after[right[:-1]] == at[1:]]
        old = np.where(next_to, rank, symbol[before[at]])
        old[before[at] < 0] = -1
        lower = np.zeros(len(at), bool)
        for new in (self.pairs.of(made, symbol[after[right]]), self.pairs.of(old, made)):
            lower |= (new >= 0) & (new < rank)
        if not lower.any():
            return at, none
        first = np.r_[True, home[1:] != home[:-1]]
        seen = np.cumsum(lower) - lower  # before this place
        wait = seen > np.maximum.accumulate(np.where(first, seen, 0))
        return at[~wait], at[wait]

    def spell(self, words: list[str]) -> list[bytes]:
        """The ids of each word as little-endian 32-bit integers; its pieces are replayed as one vocabulary."""
        split = [self.fine.findall(w) for w in words]
        pieces = list({p for parts in split for p in parts})
        known: dict[str, bytes] = {}
        low = 0
        while low < len(pieces):
            high, size = low, 0
            while high < len(pieces) and size < REPLAY_BYTES:
                size += len(pieces[high]) + 1
                high += 1
            ids, counts = self.replay([p.encode() for p in pieces[low:high]])
            data, ends = ids.astype("<u4").tobytes(), (4 * np.cumsum(counts)).tolist()
            known.update(zip(pieces[low:high], map(data.__getitem__, map(slice, [0, *ends[:-1]], ends)), strict=True))
            low = high
        get = known.__getitem__
        return [get(parts[0]) if len(parts) == 1 else b"".join(map(get, parts)) for parts in split]

    def encode(self, texts: list[str | None], known: dict[str, bytes] | None = None) -> list[bytes]:
        """Ids of each text as little-endian 32-bit integers; ``known`` words are looked up, others join them."""
        known = {} if known is None else known
        words = [COARSE.findall(t) if t else [] for t in texts]
        try:
            return [b"".join(map(known.__getitem__, w)) for w in words]
        except KeyError:
            new = list(set().union(*words).difference(known))
            known.update(zip(new, self.spell(new), strict=True))
            return [b"".join(map(known.__getitem__, w)) for w in words]

    def decode_many(self, ids: list[bytes]) -> list[bytes]:
        flat = np.frombuffer(b"".join(ids), "<u4").astype(np.int64)
        ends = self.letter_ends[flat]
        sizes = ends - np.where(flat > 0, self.letter_ends[flat - 1], 0)
        total = np.cumsum(sizes)
        data = self.letters[np.arange(total[-1] if len(total) else 0) + np.repeat(ends - total, sizes)].tobytes()
        cuts = np.r_[0, total][np.cumsum([0] + [len(x) // 4 for x in ids])].tolist()
        return [data[i:j] for i, j in zip(cuts[:-1], cuts[1:], strict=True)]

    def decode(self, ids: bytes) -> bytes:
        return self.decode_many([ids])[0]


_TABLES: dict[tuple[str, str], MergeTable] = {}


def merge_table(path: str, pattern: str) -> MergeTable:
    """One per worker process."""
    if (path, pattern) not in _TABLES:
        _TABLES[path, pattern] = MergeTable(path, pattern)
    return _TABLES[path, pattern]


def blocks(column: pa.Array, limit: int = BLOCK_CHARS) -> Iterator[tuple[int, list[str | None]]]:
    """(first row, texts) with about ``limit`` characters each."""
    start, held, size = 0, [], 0
    for i, text in enumerate(column):
        held.append(text.as_py())
        size += len(held[-1] or "")
        if size >= limit:
            yield start, held
            start, held, size = i + 1, [], 0
    if held:
        yield start, held


def _pack(items: list[bytes], narrow: bool = False) -> bytes:
    """Byte strings under a compressor; ``narrow``: 32-bit integers that fit into 16 bits."""
    sizes, data = squeeze(np.fromiter(map(len, items), np.uint32, len(items))), b"".join(items)
    if narrow:
        data = np.frombuffer(data, "<u4").astype("<u2").tobytes()
    return len(sizes).to_bytes(4, "little") + sizes + zstandard.ZstdCompressor(level=3).compress(data)


def _unpack(blob: bytes, narrow: bool = False) -> Iterator[bytes]:
    at = 4 + int.from_bytes(blob[:4], "little")
    ends, data = np.cumsum(expand(blob[4:at], np.uint32), dtype=np.int64).tolist(), zstandard.ZstdDecompressor().decompress(blob[at:])
    if narrow:
        data = np.frombuffer(data, "<u2").astype("<u4").tobytes()
    return map(data.__getitem__, map(slice, [0, *ends[:-1]], ends))


class Chunks:
    """Numbers the chunks of a partition: a new one begins with the block that follows ``CHUNK_CHARS`` characters."""

    def __init__(self):
        self.number, self.size = 0, 0

    def next_block(self, texts: list[str | None]) -> bool:
        """Whether this block begins a chunk after the first."""
        begins = self.size >= CHUNK_CHARS
        if begins:
            self.number, self.size = self.number + 1, 0
        self.size += sum(len(t) for t in texts if t)
        return begins


def _ask_words(batches: Iterator[pa.RecordBatch], buckets: int) -> Iterator[pa.RecordBatch]:
    part, chunks, held = TaskContext.get().partitionId(), Chunks(), set()

    def ship(number: int) -> pa.RecordBatch:
        words = sorted(w.encode() for w in held)  # neighbours compress well, and so do their ids
        held.clear()
        bucket = np.fromiter(map(zlib.crc32, words), np.uint32, len(words)) % np.uint32(buckets)
        order = np.argsort(bucket, kind="stable")
        cuts = np.flatnonzero(np.r_[True, bucket[order][1:] != bucket[order][:-1]]) if len(words) else np.zeros(0, np.int64)
        groups = np.split(order, cuts[1:]) if len(words) else []
        blobs = [_pack([words[i] for i in g.tolist()]) for g in groups]
        n = len(blobs)
        return pa.RecordBatch.from_arrays([pa.array(bucket[order][cuts].astype(np.int32)), pa.array([part] * n, pa.int32()), pa.array([number] * n, pa.int32()), pa.array(blobs, pa.binary())], schema=ASKED_ARROW)

    for batch in batches:
        for _, texts in blocks(batch.column(0)):
            number = chunks.number
            if chunks.next_block(texts):
                yield ship(number)
            held.update(*[COARSE.findall(t) for t in texts if t])
    if held:
        yield ship(chunks.number)
    give_back()


def _answer_words(table: pa.Table, path: str, pattern: str) -> pa.Table:
    """One bucket: its distinct words are spelt once, and every chunk gets the ids of its own."""
    merges = merge_table(path, pattern)
    sent = [list(_unpack(blob.as_py())) for blob in table["words"]]
    distinct = list(set().union(*sent))
    known = dict(zip(distinct, merges.spell([w.decode() for w in distinct]), strict=True))
    replies = [_pack([known[w] for w in words], merges.narrow) for words in sent]
    give_back()
    return pa.Table.from_arrays([table["part"].combine_chunks(), table["chunk"].combine_chunks(), table["words"].combine_chunks(), pa.array(replies, pa.binary())], schema=ANSWERED_ARROW)


def spelt_vocabulary(docs: DataFrame, path: str, pattern: str, text: str = "text") -> str:
    """Encodes the corpus vocabulary; returns the folder with the answers, a sub-folder for each partition of ``docs``."""
    folder = f"{shared_folder(docs.sparkSession, 'bpe')}/answers"
    plain = docs.select(text)
    total = plain.agg(F.sum(F.octet_length(text))).first()[0] or 0
    asked = plain.mapInArrow(partial(_ask_words, buckets=min(MOST_BUCKETS, int(total // BUCKET_BYTES) + 1)), ASKED)
    answers = asked.groupBy("bucket").applyInArrow(lambda t: _answer_words(t, path, pattern), ANSWERED)
    answers.repartition("part").sortWithinPartitions("part", "chunk").write.partitionBy("part").option("compression", "none").parquet(folder)
    return folder


class Answers:
    """What the corpus vocabulary says to one partition, a chunk at a time."""

    def __init__(self, folder: str, part: int, narrow: bool):
        self.narrow = narrow
        fs, root = file_system(f"{folder}/part={part}")
        files = [f.path for f in fs.get_file_info(pyarrow.fs.FileSelector(root, allow_not_found=True)) if f.path.endswith(".parquet")]
        tables = [pyarrow.parquet.ParquetFile(fs.open_input_file(f)).read(["chunk", "words", "ids"]) for f in files]
        self.rows = pa.concat_tables(tables) if tables else None
        self.of = self.rows["chunk"].to_numpy() if tables else None

    def known(self, chunk: int) -> dict[str, bytes]:
        out: dict[str, bytes] = {}
        for i in np.flatnonzero(self.of == chunk).tolist() if self.rows is not None else ():
            out.update(zip(map(bytes.decode, _unpack(self.rows["words"][i].as_py())), _unpack(self.rows["ids"][i].as_py(), self.narrow), strict=True))
        return out


def _encoded(batches: Iterator[pa.RecordBatch], text: str, folder: str, path: str, pattern: str) -> Iterator[tuple[pa.RecordBatch, list[bytes]]]:
    """(rows, ids of each)."""
    table, chunks, known = merge_table(path, pattern), Chunks(), None
    answers = Answers(folder, TaskContext.get().partitionId(), table.narrow)
    for batch in batches:
        at = batch.schema.get_field_index(text)
        for start, texts in blocks(batch.column(at)):
            if chunks.next_block(texts) or known is None:
                known = answers.known(chunks.number)
            yield batch.slice(start, len(texts)), table.encode(texts, known)
    give_back()


def _encode_batches(batches: Iterator[pa.RecordBatch], text: str, out: str, folder: str, path: str, pattern: str, decoded: str | None) -> Iterator[pa.RecordBatch]:
    table = merge_table(path, pattern)
    for part, ids in _encoded(batches, text, folder, path, pattern):
        columns, names = [*part.columns, pa.array(ids, pa.binary())], [*part.schema.names, out]
        if decoded:
            columns.append(pa.array(table.decode_many(ids), pa.binary()))
            names.append(decoded)
        yield pa.RecordBatch.from_arrays(columns, names)


def _new_columns(docs: DataFrame, *names: str | None) -> None:
    clash = {n.lower() for n in names if n} & {c.lower() for c in docs.columns}
    if clash:
        raise ValueError(f"there are columns {sorted(clash)} already")


def encode(docs: DataFrame, path: str, pattern: str, text: str = "text", out: str = "ids", decoded: str | None = None) -> DataFrame:
    """Adds ``out``, the token ids of ``text`` as little-endian 32-bit integers, and ``decoded``, the bytes they spell."""
    _new_columns(docs, out, decoded)
    folder = spelt_vocabulary(docs, path, pattern, text)
    schema = T.StructType([*docs.schema.fields, T.StructField(out, T.BinaryType()), *([T.StructField(decoded, T.BinaryType())] if decoded else [])])
    return docs.mapInArrow(partial(_encode_batches, text=text, out=out, folder=folder, path=path, pattern=pattern, decoded=decoded), schema)


def decode(encoded: DataFrame, path: str, pattern: str, ids: str = "ids", out: str = "text") -> DataFrame:
    """Adds ``out``, the text of the ids; byte sequences that are not UTF-8 become replacement characters."""
    _new_columns(encoded, out)

    def work(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = merge_table(path, pattern)
        for batch in batches:
            texts = [x.decode("utf-8", "replace") for x in table.decode_many([x.as_py() or b"" for x in batch.column(batch.schema.get_field_index(ids))])]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(texts, pa.string())], [*batch.schema.names, out])

    return encoded.mapInArrow(work, T.StructType([*encoded.schema.fields, T.StructField(out, T.StringType())]))


def _digest_batches(batches: Iterator[pa.RecordBatch], folder: str, path: str, pattern: str) -> Iterator[pa.RecordBatch]:
    table = merge_table(path, pattern)
    sha = lambda x: hashlib.sha256(x).hexdigest()
    for part, ids in _encoded(batches, "text", folder, path, pattern):
        yield pa.RecordBatch.from_arrays(
            [part.column(0), pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array(list(map(sha, ids)), pa.string()), pa.array(list(map(sha, table.decode_many(ids))), pa.string())],
            ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
        )


def digest(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """Per document: how many ids, and digests of the ids and of what they decode to."""
    plain = docs.select("doc_id", "text")
    folder = spelt_vocabulary(plain, path, pattern)
    return plain.mapInArrow(partial(_digest_batches, folder=folder, path=path, pattern=pattern), T.StructType([plain.schema["doc_id"], *T.StructType.fromDDL("n_tokens long, ids_sha256 string, decoded_sha256 string").fields]))
