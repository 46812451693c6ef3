"""Substring deduplication over words by seed and extend.

Seeds are winnowed anchors: the leftmost least ``seed``-word gram of every window of ``window`` words, so two equal windows
always have their anchor at the same place.  Documents meet on anchors (a packed census rather than pairs); around an anchor
that stands in several documents the match is extended both ways, one word of left context at a time: each extension is a
window, identified by 96 bits of content from two independent hashes of its words, and its earliest document is found in a second census.  A window that also starts
in a document with a smaller id is a repeat; overlapping repeats merge into maximal spans of at least ``window`` words.

Windows are judged on the input, so the result does not depend on an order of removal.

Defined results: a null text has no words; texts shorter than the window keep all words; rows that share a doc_id do not repeat
each other (neither is smaller); a null doc_id is smaller than all others; an empty table gives an empty table; other columns
play no part.
"""

from __future__ import annotations

import hashlib
import re
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .census import ASK, Chunk, Layout, answered, ask, bundle, chunked, elsewhere, layout, per_chunk, read_answers, recall, remember, unbundle
from .textbytes import U64, combine, local_min, slabs

POSITION_BITS = 26
SPAN = pa.struct([("start", pa.int32()), ("words", pa.int32())])
RESULT = "doc_id long, n_words long, n_removed long, spans array<struct<start:int,words:int>>, kept binary"
RESULT_ARROW = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("spans", pa.list_(SPAN)), ("kept", pa.binary())])


class Words:
    """Word hashes of a chunk in one array; documents are ranges of it."""

    def __init__(self, chunk: Chunk, check: bool):
        hashes, others, starts, ends, bounds, base, byte = [], [], [], [], [np.zeros(1, np.int64)], 0, 0
        for slab in slabs(chunk.texts):
            hashes.append(slab.word_hashes(21))
            if check:
                others.append(slab.word_hashes(22))
            starts.append(slab.words[0] + byte)
            ends.append(slab.words[1] + byte)
            bounds.append(slab.word_bounds[1:] + base)
            base += len(hashes[-1])
            byte += len(slab.buf)
        cat = lambda x, t: np.concatenate(x) if x else np.zeros(0, t)
        self.others = cat(others, U64)
        self.hashes, self.starts, self.ends, self.bounds = cat(hashes, U64), cat(starts, np.int64), cat(ends, np.int64), np.concatenate(bounds)

    def __len__(self) -> int:
        return len(self.hashes)


def anchor_runs(words: Words, window: int, seed: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Runs of windows with the same anchor: first window, number of windows, where the anchor stands."""
    n = len(words) - window + 1
    if n <= 0:
        return (np.zeros(0, np.int64),) * 3
    low_bits = U64((1 << POSITION_BITS) - 1)
    grams = combine(words.hashes, seed, 1)
    where = np.empty(n, np.int64)
    step = 1 << 18
    for i in range(0, n, step):  # positions count from the piece, which leaves room for any length
        part = grams[i : i + step + window - seed]
        least = local_min((part & ~low_bits) | np.arange(len(part), dtype=U64), window - seed + 1)
        where[i : i + step] = (least & low_bits).astype(np.int64) + i
    short = np.zeros(len(words) + 1, np.int32)
    np.add.at(short, np.maximum(words.bounds[1:] - window + 1, words.bounds[:-1]), 1)
    np.add.at(short, words.bounds[1:], -1)
    starts = np.flatnonzero(np.cumsum(short)[:n] == 0)
    if not len(starts):
        return (np.zeros(0, np.int64),) * 3
    at = where[starts]
    run = np.flatnonzero(np.r_[True, (at[1:] != at[:-1]) | (starts[1:] != starts[:-1] + 1)])
    return starts[run], np.diff(np.r_[run, len(starts)]), at[run]


class Rounds:
    """What one chunk knows after the answers it has so far."""

    def __init__(self, chunk: Chunk, answers: dict[int, pa.Table], plan: Layout, window: int, seed: int, upto: int, last: bool = False):
        self.words = words = Words(chunk, check=upto == 2 and not last)
        if upto == 1:
            first, size, where = anchor_runs(words, window, seed)
            self.state = bundle([np.diff(first, prepend=0).astype(np.uint32), size.astype(np.uint16), (where - first).astype(np.uint16)])
        else:
            first, size, where = (x.astype(np.int64) for x in unbundle(recall(answers.get(1)), [np.uint32, np.uint16, np.uint16]))
            first = np.cumsum(first)
            where += first
        grams = combine(words.hashes, seed, 1)
        self.seeds, back, counts = np.unique(grams[where], return_inverse=True, return_counts=True)
        if upto == 1:
            return
        shared = ((read_answers(answers.get(1), self.seeds, plan.buckets) > 0) | (counts > 1))[back]
        first, size = first[shared], size[shared]
        self.start = np.repeat(first, size) + np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
        doc = np.searchsorted(words.bounds, self.start, side="right") - 1
        self.doc_id = chunk.order_ids[doc] if len(doc) else np.zeros(0, np.int64)
        content = combine(words.hashes, window, 2)[self.start] if len(self.start) else np.zeros(0, U64)
        self.windows, some, self.back = np.unique(content, return_index=True, return_inverse=True)
        if not last:
            self.check = combine(words.others, window, 3)[self.start[some]].astype(np.uint32) if len(some) else np.zeros(0, np.uint32)
        self.earliest = np.full(len(self.windows), np.iinfo(np.int64).max)
        np.minimum.at(self.earliest, self.back, self.doc_id)

    def repeats(self, reply: pa.Table | None, plan: Layout) -> np.ndarray:
        """First words of the windows that also start in a document with a smaller id."""
        return self.start[(read_answers(reply, self.windows, plan.buckets) > 0)[self.back] | (self.earliest[self.back] < self.doc_id)]


def has_earlier(keys: np.ndarray, owners: np.ndarray, check: np.ndarray, doc_id: np.ndarray) -> np.ndarray:
    order = np.lexsort((doc_id, check, keys))
    k, c, d = keys[order], check[order], doc_id[order]
    new = np.r_[True, (k[1:] != k[:-1]) | (c[1:] != c[:-1])]
    out = np.zeros(len(keys), bool)
    out[order] = d[np.flatnonzero(new)][np.cumsum(new) - 1] < d
    return out


def ask_anchors(chunk, answers, plan, shape):
    r = Rounds(chunk, answers, plan, *shape, upto=1)
    return remember(ask(chunk.number, r.seeds, {}, plan.buckets, keep_bits=48), chunk.number, r.state)


def ask_windows(chunk, answers, plan, shape):
    r = Rounds(chunk, answers, plan, *shape, upto=2)
    return ask(chunk.number, r.windows, {"check": r.check, "doc_id": r.earliest}, plan.buckets)


def cut(chunk, answers, plan, shape):
    r = Rounds(chunk, answers, plan, *shape, upto=2, last=True)
    words, n = r.words, len(r.words)
    change = np.zeros(n + 1, np.int32)
    at = r.repeats(answers.get(2), plan)
    np.add.at(change, at, 1)
    np.add.at(change, at + shape[0], -1)
    gone = np.cumsum(change[:-1]) > 0
    inner = words.bounds[1:-1][words.bounds[1:-1] < n]
    begins, ends = gone & ~np.r_[False, gone[:-1]][:n], gone & ~np.r_[gone[1:], False][:n]
    begins[inner] = gone[inner]
    ends[inner[inner > 0] - 1] = gone[inner[inner > 0] - 1]
    first, last = np.flatnonzero(begins), np.flatnonzero(ends)
    home = np.searchsorted(words.bounds, first, side="right") - 1
    spans = pa.ListArray.from_arrays(
        pa.array(np.searchsorted(first, words.bounds).astype(np.int32)),
        pa.StructArray.from_arrays([pa.array((first - words.bounds[home]).astype(np.int32)), pa.array((last - first + 1).astype(np.int32))], fields=list(SPAN)),
    )
    kept = ~gone
    lengths = (words.ends - words.starts)[kept]
    total = np.r_[0, np.cumsum(lengths + 1)]
    ink = np.zeros(len(chunk.buf) + 1, np.int8)
    np.add.at(ink, words.starts[kept], 1)
    np.add.at(ink, words.ends[kept], -1)
    out = np.full(total[-1], 0x20, np.uint8)
    room = np.ones(total[-1], bool)
    room[total[1:] - 1] = False
    out[room] = chunk.buf[np.cumsum(ink[:-1], dtype=np.int8) > 0]
    edges = total[np.r_[0, np.cumsum(kept)][words.bounds]]
    data = out.tobytes()
    texts = [data[i : max(i, j - 1)] for i, j in zip(edges[:-1], edges[1:], strict=True)]
    count = lambda x: np.diff(np.r_[0, np.cumsum(x)][words.bounds])
    return pa.Table.from_arrays([chunk.ids, pa.array(np.diff(words.bounds)), pa.array(count(gone)), spans, pa.array(texts, pa.binary())], schema=RESULT_ARROW)


def remove_repeated_passages(docs: DataFrame, window: int = 13, doc_id: str = "doc_id", text: str = "text", seed: int = 0) -> DataFrame:
    """(doc_id, n_words, n_removed, spans, kept): words not covered by an earlier document's ``window`` words, joined by spaces."""
    shape = (window, seed or max(1, min(5, window // 2)))
    plan = layout(docs, text)
    source = chunked(docs, doc_id, text, plan)
    first = answered(per_chunk(source, None, partial(ask_anchors, plan=plan, shape=shape), ASK), 1, [], elsewhere)
    second = answered(per_chunk(source, first, partial(ask_windows, plan=plan, shape=shape), ASK), 2, [np.uint32, np.int64], has_earlier)
    return per_chunk(source, first.unionByName(second), partial(cut, plan=plan, shape=shape), RESULT)


def digest(result: DataFrame) -> DataFrame:
    return result.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def brute_force(rows: list[tuple[int, str | None]], window: int) -> dict[int, tuple[int, int, str]]:
    """The definition, for small inputs with distinct ids: doc_id -> (n_words, n_removed, sha256)."""
    split = {i: re.findall(r"[^\x20\x09-\x0D]+", t or "") for i, t in rows}
    earliest: dict[tuple, int] = {}
    for i in sorted(split):
        for j in range(len(split[i]) - window + 1):
            earliest.setdefault(tuple(split[i][j : j + window]), i)
    out = {}
    for i, words in split.items():
        gone = [False] * len(words)
        for j in range(len(words) - window + 1):
            if earliest[tuple(words[j : j + window])] < i:
                gone[j : j + window] = [True] * window
        kept = " ".join(w for w, g in zip(words, gone, strict=True) if not g)
        out[i] = (len(words), sum(gone), hashlib.sha256(kept.encode()).hexdigest())
    return out
