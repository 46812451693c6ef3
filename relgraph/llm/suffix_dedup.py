"""Suffix-array deduplication by depth-limited radix sort.

Every byte position that has ``length`` bytes left in its document starts a suffix; suffixes are ordered only through those
bytes, by most-significant-digit passes, and after the last pass the groups of equal suffixes are exactly the strings of
``length`` bytes that occur more than once.  A group of one leaves after the pass that isolates it.  Digits are content keys:

1. the seed: the leftmost least ``seed``-byte gram among the suffix's ``length`` bytes.  Equal suffixes have it at the same
   offset, and neighbouring suffixes share it, so this pass costs one entry per run of suffixes;
2. the cell: suffixes of a run by offset of the seed, ``cell`` offsets at a time, keyed by the bytes that all windows of the
   cell have in common; a unique key drops the cell.  A cell whose covering bytes stand elsewhere too is repeated as a whole;
3. the suffix: the whole ``length`` bytes, only for cells at the edge of a repeat and one witness of each complete cell beside it.

Groups are settled by hashes (pass 2 and 3: 96 bits and more); no other approximation is made.

Defined results: a null text is empty; matches never cross documents; rows that share a doc_id are separate documents; equal rows
are copies of each other, so both lose what they share; an empty table gives an empty table; other columns play no part.
"""

from __future__ import annotations

import hashlib
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .census import ASK, Chunk, Layout, answered, ask, bundle, chunked, elsewhere, layout, per_chunk, read_answers, recall, remember, unbundle
from .textbytes import U64, eights, local_min, mix, rolling

SEGMENT = 1 << 18
POSITION_BITS = 23
RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary"
RESULT_ARROW = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept", pa.binary())])


def gram_order(buf: np.ndarray, seed: int) -> np.ndarray:
    """A cheap content-only order of the ``seed``-byte grams: the least one of a window is its seed."""
    n = len(buf) - seed + 1
    if seed < 8:
        out = np.zeros(n, U64)
        for j in range(seed):
            out = out * U64(257) + buf[j : j + n]
    else:
        at = eights(buf)
        out = at[:n].copy()
        for j in [*range(8, seed - 7, 8), seed - 8]:
            out *= U64(0x9FB21C651E98DF25)
            out ^= out >> U64(35)
            out += at[j : j + n]
    out *= U64(0xD6E8FEB86659FD93)
    out ^= out >> U64(32)
    out *= U64(0xD6E8FEB86659FD93)
    return out


def find_runs(chunk: Chunk, length: int, seed: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Runs of suffix starts that share a seed: first start, number of starts, where the seed stands."""
    firsts, sizes, wheres = [], [], []
    buf, low_bits = chunk.buf, U64((1 << POSITION_BITS) - 1)
    short = np.zeros(len(buf) + 1, np.int8)  # starts with less than ``length`` bytes left in their document
    np.add.at(short, np.maximum(chunk.off[1:] - length + 1, chunk.off[:-1]), 1)
    np.add.at(short, chunk.off[1:], -1)
    valid = np.cumsum(short[:-1], dtype=np.int8) == 0
    for base in range(0, len(buf) - length + 1, SEGMENT):
        part = buf[base : base + SEGMENT + length - 1]
        keys = gram_order(part, seed)
        keys &= ~low_bits
        keys |= np.arange(len(keys), dtype=U64)
        where = (local_min(keys, length - seed + 1) & low_bits).astype(np.int32)
        starts = np.flatnonzero(valid[base : base + len(where)])
        if len(starts):
            at = where[starts]
            run = np.flatnonzero(np.r_[True, (at[1:] != at[:-1]) | (starts[1:] != starts[:-1] + 1)])
            firsts.append(starts[run] + base)
            sizes.append(np.diff(np.r_[run, len(starts)]))
            wheres.append(at[run].astype(np.int64) + base)
    return tuple(np.concatenate(x) if x else np.zeros(0, np.int64) for x in (firsts, sizes, wheres))


def range_hashes(buf: np.ndarray, start: np.ndarray, end: np.ndarray, which: int, gram: int) -> np.ndarray:
    """Hashes of byte ranges sorted (nearly) by start, segment by segment; ranges have ``gram`` bytes at least and SEGMENT / 2 at most."""
    out = np.zeros(len(start), U64)
    segment = start // SEGMENT
    order = None if (segment[1:] >= segment[:-1]).all() else np.argsort(segment, kind="stable")
    cuts = np.searchsorted(segment if order is None else segment[order], np.arange(len(buf) // SEGMENT + 2))
    for k in np.flatnonzero(np.diff(cuts)):
        at = slice(cuts[k], cuts[k + 1]) if order is None else order[cuts[k] : cuts[k + 1]]
        base = k * SEGMENT
        prefix = rolling(which).prefix(eights(buf[base : base + SEGMENT * 3 // 2], gram))
        out[at] = rolling(which).spans(prefix, start[at] - base, end[at] - base - gram + 1)
    return out


class Passes:
    """What one chunk knows after the answers it has so far; deterministic, so that later rounds derive the same keys again."""

    def __init__(self, chunk: Chunk, answers: dict[int, pa.Table], plan: Layout, length: int, seed: int, cell: int, upto: int, last: bool = False):
        self.chunk, self.plan, self.length = chunk, plan, length
        buf, gram = chunk.buf, min(8, seed)
        if upto == 1:
            first, size, where = find_runs(chunk, length, seed)
            self.state = bundle([np.diff(first, prepend=0).astype(np.uint32), size.astype(np.uint16), (where - first).astype(np.uint16)])
        else:
            first, size, where = (x.astype(np.int64) for x in unbundle(recall(answers.get(1)), [np.uint32, np.uint16, np.uint16]))
            first = np.cumsum(first)
            where += first
        self.seeds, back, counts = np.unique(range_hashes(buf, where, where + seed, 11, gram), return_inverse=True, return_counts=True)
        if upto == 1:
            return
        repeated = ((read_answers(answers.get(1), self.seeds, plan.buckets) > 0) | (counts > 1))[back]
        first, size, where = first[repeated], size[repeated], where[repeated]
        near, far = (where - first - size + 1) // cell, (where - first) // cell  # cells of a run, by offset of the seed
        n = far - near + 1
        at = np.repeat(where, n)
        group = np.repeat(far, n) - (np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n))
        self.low = np.maximum(np.repeat(first, n), at - cell * group - cell + 1)
        self.high = np.minimum(np.repeat(first + size - 1, n), at - cell * group)
        middle, shape = at - cell * group, (at - self.low).astype(U64)
        core = mix(range_hashes(buf, middle, middle + length - cell + 1, 11, gram) + group.astype(U64))
        cover = mix(range_hashes(buf, self.low, self.high + length, 11, gram) + shape)
        check = mix(range_hashes(buf, self.low, self.high + length, 12, gram) + shape)
        order = np.lexsort((cover, core))  # cells sorted by (core, cover); one entry per distinct pair
        new = np.r_[True, (core[order][1:] != core[order][:-1]) | (cover[order][1:] != cover[order][:-1])] if len(order) else np.zeros(0, bool)
        head, entry = np.flatnonzero(new), np.cumsum(new) - 1
        picked = order[head]
        self.core, self.cover, self.check = core[picked], cover[picked], check[picked].astype(np.uint32)
        self.several = np.diff(np.r_[head, len(order)]) > 1
        if upto == 2:
            return
        verdict = read_answers(answers.get(2), self.core, plan.buckets)
        self.whole = np.zeros(len(order), bool)
        self.whole[order] = ((verdict & 1) > 0)[entry]
        send = np.zeros(len(order), bool)
        send[picked] = (verdict & 2) > 0  # one witness of each distinct cell that has others beside it
        at = np.flatnonzero(send)
        n = self.high[at] - self.low[at] + 1
        self.suffix = np.repeat(self.low[at], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        self.windows, some, self.back, self.counts = np.unique(range_hashes(buf, self.suffix, self.suffix + length, 12, gram), return_index=True, return_inverse=True, return_counts=True)
        if not last:
            first = self.suffix[some]
            self.window_check = range_hashes(buf, first, first + length, 13, gram).astype(np.uint32)

    def removed(self, reply: pa.Table | None) -> np.ndarray:
        """Mask over the chunk's bytes."""
        single = ((read_answers(reply, self.windows, self.plan.buckets) > 0) | (self.counts > 1))[self.back]
        change = np.zeros(len(self.chunk.buf) + 1, np.int16)  # at most ``length`` suffixes and as many cells cover a byte
        np.add.at(change, self.low[self.whole], 1)
        np.add.at(change, self.high[self.whole] + self.length, -1)
        np.add.at(change, self.suffix[single], 1)
        np.add.at(change, self.suffix[single] + self.length, -1)
        return np.cumsum(change[:-1], dtype=np.int16) > 0


def decide_cells(keys: np.ndarray, owners: np.ndarray, cover: np.ndarray, check: np.ndarray, several: np.ndarray) -> np.ndarray:
    """Bit 1: the whole cell stands elsewhere.  Bit 2: its suffixes take part in the last pass."""
    order = np.lexsort((owners, check, cover, keys))
    k, v, c = keys[order], cover[order], check[order]
    new_core = np.r_[True, k[1:] != k[:-1]]
    new_cell = new_core | np.r_[True, (v[1:] != v[:-1]) | (c[1:] != c[:-1])]
    cell = np.cumsum(new_cell) - 1
    core = np.cumsum(new_core) - 1
    times = np.bincount(cell, weights=1 + several[order])
    kinds = np.bincount(core, weights=new_cell)
    out = np.zeros(len(keys), np.uint8)
    out[order] = (times[cell] > 1) | ((kinds[core] > 1) & new_cell) << 1
    return out


def decide_suffixes(keys: np.ndarray, owners: np.ndarray, check: np.ndarray) -> np.ndarray:
    """Whether another chunk has the string (each chunk sends a string once)."""
    order = np.lexsort((check, keys))
    k, c = keys[order], check[order]
    group = np.cumsum(np.r_[True, (k[1:] != k[:-1]) | (c[1:] != c[:-1])]) - 1
    out = np.zeros(len(keys), bool)
    out[order] = np.bincount(group)[group] > 1
    return out


def ask_seeds(chunk, answers, plan, shape):
    p = Passes(chunk, answers, plan, *shape, upto=1)
    return remember(ask(chunk.number, p.seeds, {}, plan.buckets, keep_bits=48), chunk.number, p.state)


def ask_cells(chunk, answers, plan, shape):
    p = Passes(chunk, answers, plan, *shape, upto=2)
    return ask(chunk.number, p.core, {"cover": p.cover, "check": p.check, "several": p.several.astype(np.uint8)}, plan.buckets)


def ask_suffixes(chunk, answers, plan, shape):
    p = Passes(chunk, answers, plan, *shape, upto=3)
    return ask(chunk.number, p.windows, {"check": p.window_check}, plan.buckets)


def cut(chunk, answers, plan, shape):
    p = Passes(chunk, answers, plan, *shape, upto=3, last=True)
    gone = p.removed(answers.get(3))
    begins = gone.copy()
    begins[1:] &= ~gone[:-1]
    inner = chunk.off[:-1][chunk.off[:-1] < len(gone)]
    begins[inner] = gone[inner]  # a span ends with its document
    sums = lambda x: np.diff(np.searchsorted(np.flatnonzero(x).astype(np.int32), chunk.off))
    kept = chunk.buf[~gone].tobytes()
    left = np.r_[0, np.cumsum(np.diff(chunk.off) - sums(gone))]
    texts = [kept[i:j] for i, j in zip(left[:-1], left[1:], strict=True)]
    out = pa.Table.from_arrays([chunk.ids, pa.array(np.diff(chunk.off)), pa.array(sums(gone)), pa.array(sums(begins)), pa.array(texts, pa.binary())], schema=RESULT_ARROW)
    if chunk.carry is None:
        return out
    out = out.set_column(4, "kept", pa.array([t.decode("utf-8", "ignore") for t in texts]))
    return out.append_column("carry", chunk.carry)


def remove_repeated_strings(docs: DataFrame, length: int = 200, doc_id: str = "doc_id", text: str = "text", seed: int = 0, cell: int = 16, carry: tuple[str, ...] = ()) -> DataFrame:
    """Removes every byte covered by a ``length``-byte string that also starts elsewhere.

    (doc_id, n_bytes, n_removed, n_spans, kept): ``kept`` holds the remaining UTF-8 bytes; a span may end inside a character.
    With ``carry``, columns of ``docs`` that come along as a struct, ``kept`` is text, without what is left of cut characters.
    """
    seed = seed or max(1, min(24, length // 2))
    cell = max(1, min(cell, (length - seed) // 2 or 1))
    shape = (length, seed, cell)
    plan = layout(docs, text)
    source = chunked(docs, doc_id, text, plan, carry)
    first = answered(per_chunk(source, None, partial(ask_seeds, plan=plan, shape=shape), ASK), 1, [], elsewhere)
    second = answered(per_chunk(source, first, partial(ask_cells, plan=plan, shape=shape), ASK), 2, [np.uint64, np.uint32, np.uint8], decide_cells)
    known = first.unionByName(second)
    third = answered(per_chunk(source, known, partial(ask_suffixes, plan=plan, shape=shape), ASK), 3, [np.uint32], decide_suffixes)
    schema = f"{RESULT.removesuffix('binary')}string, carry {source.schema['carry'].dataType.simpleString()}" if carry else RESULT
    return per_chunk(source, known.unionByName(third), partial(cut, plan=plan, shape=shape), schema)


def digest(result: DataFrame) -> DataFrame:
    return result.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


def brute_force(texts: list[bytes], length: int) -> list[tuple[int, int, int, str]]:
    """The definition, for small inputs: (n_bytes, n_removed, n_spans, sha256) by document."""
    seen: dict[bytes, int] = {}
    for t in texts:
        for i in range(len(t) - length + 1):
            seen[t[i : i + length]] = seen.get(t[i : i + length], 0) + 1
    out = []
    for t in texts:
        gone = [False] * len(t)
        for i in range(len(t) - length + 1):
            if seen[t[i : i + length]] > 1:
                gone[i : i + length] = [True] * length
        spans = sum(g and not (i and gone[i - 1]) for i, g in enumerate(gone))
        out.append((len(t), sum(gone), spans, hashlib.sha256(bytes(b for b, g in zip(t, gone, strict=True) if not g)).hexdigest()))
    return out
