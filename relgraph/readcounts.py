"""How many batches of an epoch read a node, from packed blocks of edges and sets.

The same draws and sets as ``batchsets``, but rows of Spark are blocks: a bucket of nodes gets its edges, or the sets of batches that reach it,
as arrays.  A task holds one bucket; the number of buckets follows from the reads of the hop before, so a bucket has some ``FILL`` reads.  Edges of
a destination are cut to the fanout, and sets to their union, whenever more than that has come in.
"""

from __future__ import annotations

import struct
from collections import Counter
from collections.abc import Callable, Iterator, Sequence
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .batchsets import COUNTS, coded, codes, live_relations, type_name
from .functions.digests import pair_digests
from .graph import HeteroGraph, Relation
from .sources.folders import shuffles_removed, stored

FILL = 1 << 22
#: Edges or reads that are packed at once.
CHUNK = 1 << 20
MAX_BUCKETS = 4096
#: ``kind``: code of the nodes of a set block, or -1 - number of the relation of an edge block, or ``TALLY``; ``m``: nodes or edges; ``width``: bytes of a number, or ``GAPS``.
BLOCKS = "bucket int, kind int, m int, width int, data binary"
#: A row of two numbers, the reads that came into a bucket and those that its union has left.
TALLY = -(1 << 30)
#: Numbers of a set as their distances, a byte each; those from ``FAR`` on follow in full.
GAPS, FAR = 1, 255
Sets = tuple[np.ndarray, np.ndarray, np.ndarray]


def bucket_count(reads: int) -> int:
    return int(min(MAX_BUCKETS, max(16, -(-reads // FILL))))


def _buckets(ids: np.ndarray, code: int, n: int) -> np.ndarray:
    x = ids.astype(np.int64).view(np.uint64) + np.uint64((code + 1) * 0x9E3779B97F4A7C15 % 2**64)
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return ((x ^ (x >> np.uint64(29))) % np.uint64(n)).astype(np.uint16)


def _blocks(rows: list[tuple[int, int, int, int, bytes]]) -> pa.RecordBatch:
    columns = list(zip(*rows))
    return pa.RecordBatch.from_arrays([*[pa.array(c, pa.int32()) for c in columns[:4]], pa.array(columns[4], pa.binary())], ["bucket", "kind", "m", "width", "data"])


def _ranges(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    ends = np.cumsum(counts)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(starts - (ends - counts), counts)


def edge_blocks(ways: Sequence[tuple[int, int, bool]], n: int, ends: Sequence[tuple[int, int]] | None = None) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Blocks of edges (src, dst) by the bucket of the destination; ``ways``: (destination's code, relation, other way round) of the relations that have them.

    ``ends``: for each way, the columns of src and dst where rows hold edges of several relations.
    """

    def pack(parts: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        columns = [np.concatenate([p.column(i).to_numpy(zero_copy_only=False) for p in parts]) for i in range(parts[0].num_columns)]
        narrow = [x.min() >= 0 and x.max() < 1 << 32 for x in columns]
        dealt: dict[tuple[int, int], tuple[np.ndarray, list[int]]] = {}
        for (code, rel, back), pair in zip(ways, ends or [(0, 1)] * len(ways)):
            s, d = reversed(pair) if back else pair
            if (d, code) not in dealt:
                at = _buckets(columns[d], code, n)
                dealt[d, code] = np.argsort(at, kind="stable"), np.cumsum(np.bincount(at, minlength=n)).tolist()
            order, stops = dealt[d, code]
            width = 4 if narrow[s] and narrow[d] else 8
            src, dst = (columns[i].astype(np.uint32 if width == 4 else np.int64)[order] for i in (s, d))
            yield _blocks([(b, -1 - rel, z - a, width, dst[a:z].tobytes() + src[a:z].tobytes()) for b, (a, z) in enumerate(zip([0, *stops[:-1]], stops)) if z > a])

    def run(frames):
        parts, rows = [], 0
        for frame in frames:
            parts.append(frame)
            rows += frame.num_rows
            if rows >= CHUNK:
                yield from pack(parts)
                parts, rows = [], 0
        if rows:
            yield from pack(parts)

    return run


def _all_blocks(graph: HeteroGraph, live: Sequence[Relation], n: int) -> list[DataFrame]:
    """Edge blocks of the relations; one that has its reverse beside it is read once for both, and a table once for all relations that name it."""
    known, at = codes(graph), {r: i for i, r in enumerate(live)}
    tables: dict[int, tuple[DataFrame, list[str], list[tuple[int, int, bool]], list[tuple[int, int]]]] = {}
    for r in live:
        if r.reversed and r.src != r.dst and r.reverse() in at:
            continue
        ways = [(known[r.dst], at[r], False)]
        if not r.reversed and r.src != r.dst and r.reverse() in at:
            ways.append((known[r.src], at[r.reverse()], True))
        table, *pair = graph.scans.get(r) or (graph.repeated.get(r, graph.edges[r]), "src", "dst")
        _, columns, all_ways, ends = tables.setdefault(id(table), (table, [], [], []))
        columns += [c for c in pair if c not in columns]
        all_ways += ways
        ends += [(columns.index(pair[0]), columns.index(pair[1]))] * len(ways)
    return [table.select(*columns).mapInArrow(edge_blocks(ways, n, ends), BLOCKS) for table, columns, ways, ends in tables.values()]


def _gaps(starts: np.ndarray, numbers: np.ndarray, dtype: type) -> tuple[np.ndarray, np.ndarray, np.ndarray] | None:
    """Distances in a byte each, the far ones, and how many of these come before each; nothing where that is not shorter."""
    if not len(numbers):
        return None
    gaps = np.empty(len(numbers), dtype)
    gaps[0] = numbers[0]
    np.subtract(numbers[1:], numbers[:-1], out=gaps[1:], casting="unsafe")
    gaps[starts] = numbers[starts]
    far = gaps >= FAR
    before = np.zeros(len(numbers) + 1, np.int64)
    np.cumsum(far, out=before[1:])
    if len(numbers) + gaps.itemsize * before[-1] >= 0.9 * gaps.itemsize * len(numbers):
        return None
    return np.where(far, FAR, gaps).astype(np.uint8), gaps[far], before


def _messages(code: int, ids: np.ndarray, starts: np.ndarray, counts: np.ndarray, numbers: np.ndarray, n: int, shift: int = 0) -> Iterator[pa.RecordBatch]:
    """Blocks of nodes with the ``counts`` numbers, in order, that begin at ``starts``, by bucket; ``shift`` is added to their code."""
    at = _buckets(ids, code, n)
    order = np.argsort(at, kind="stable")
    ids, starts, counts = ids[order], starts[order], counts[order]
    reads, width = np.cumsum(counts), 2 if not len(numbers) or numbers.max() < 1 << 16 else 4
    numbers = numbers.astype(np.uint16 if width == 2 else np.uint32, copy=False)
    short = _gaps(starts, numbers, numbers.dtype.type)
    buckets = at[order]
    begin = 0
    while begin < len(ids):  # a chunk of reads is gathered at once, and cut by bucket
        stop = max(begin + 1, int(np.searchsorted(reads, (reads[begin - 1] if begin else 0) + CHUNK, "right")))
        s, c = starts[begin:stop], counts[begin:stop]
        cuts = np.r_[0, np.flatnonzero(np.diff(buckets[begin:stop])) + 1, stop - begin]
        upto = np.r_[0, np.cumsum(c)][cuts].tolist()
        where = _ranges(s, c)
        near = (short[0] if short else numbers)[where].tobytes()
        size = 1 if short else width
        if short:
            first = short[2][s]
            many = short[2][s + c] - first
            far, far_upto = short[1][_ranges(first, many)].tobytes(), (np.r_[0, np.cumsum(many)][cuts] * width).tolist()
        names, sizes = ids[begin:stop].tobytes(), c.astype(np.uint32).tobytes()
        cuts = cuts.tolist()
        yield _blocks([
            (b, code + shift, z - a, GAPS if short else width, names[8 * a : 8 * z] + sizes[4 * a : 4 * z] + near[size * upto[i] : size * upto[i + 1]] + (far[far_upto[i] : far_upto[i + 1]] if short else b""))
            for i, (b, a, z) in enumerate(zip(buckets[begin:stop][cuts[:-1]].tolist(), cuts[:-1], cuts[1:]))
        ])
        begin = stop


def target_blocks(code: int, n: int, shift: int = 0) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Sets of the targets (id, batch_id) themselves."""

    def run(frames):
        for frame in frames:
            if frame.num_rows:
                ids, numbers = (frame.column(i).to_numpy(zero_copy_only=False) for i in range(2))
                yield from _messages(code, ids, np.arange(len(ids)), np.ones(len(ids), np.int64), numbers.astype(np.uint32), n, shift)

    return run


def _rows(frames: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, int, int, memoryview]]:
    for frame in frames:
        kinds, ms, widths = (frame.column(i).to_pylist() for i in (1, 2, 3))
        data = frame.column(4)
        for i, (kind, m, width) in enumerate(zip(kinds, ms, widths)):
            if kind != TALLY:
                yield kind, m, width, memoryview(data[i].as_buffer())


def _set_of(m: int, width: int, data: memoryview) -> Sets:
    ids, counts = np.frombuffer(data, np.int64, m), np.frombuffer(data, np.uint32, m, 8 * m).astype(np.int64)
    if width != GAPS:
        return ids, counts, np.frombuffer(data, np.uint16 if width == 2 else np.uint32, -1, 12 * m)
    ends = np.cumsum(counts)
    near = np.frombuffer(data, np.uint8, ends[-1], 12 * m)
    far = np.flatnonzero(near == FAR)
    sums = near.astype(np.uint32)
    if len(far):
        rest = bytes(data[12 * m + len(near) :])
        sums[far] = np.frombuffer(rest, np.uint16 if len(rest) == 2 * len(far) else np.uint32)
    np.cumsum(sums, out=sums)
    sums -= np.repeat(np.r_[np.uint32(0), sums[ends[:-1] - 1]], counts)
    return ids, counts, sums


def _joined(parts: list[tuple[np.ndarray, ...]]) -> tuple[np.ndarray, ...]:
    return parts[0] if len(parts) == 1 else tuple(np.concatenate(x) for x in zip(*parts))


def _keys(parts: list[Sets], distinct: bool = True) -> tuple[np.ndarray, np.ndarray, int]:
    """Nodes in order, and the sorted keys (number of the node, batch), each once where ``distinct``, with the bits of the batch."""
    ids, counts, numbers = _joined(parts)
    nodes, group = np.unique(ids, return_inverse=True)
    bits = int(numbers.max()).bit_length() if len(numbers) else 0
    dtype = np.uint32 if bits + len(nodes).bit_length() <= 32 else np.uint64
    key = np.repeat(group.astype(dtype) << dtype(bits), counts)
    key |= numbers.astype(dtype)
    key.sort()
    return nodes, key[np.r_[True, key[1:] != key[:-1]]] if distinct and len(key) else key, bits


def _distinct_counts(nodes: np.ndarray, key: np.ndarray, bits: int) -> np.ndarray:
    """How many different sorted keys a node has; every node has one."""
    if not len(key):
        return np.zeros(len(nodes), np.int64)
    starts = np.searchsorted(key, np.arange(len(nodes), dtype=key.dtype) << key.dtype.type(bits))
    return np.add.reduceat(np.r_[True, key[1:] != key[:-1]], starts, dtype=np.int64)


def _union(parts: list[Sets]) -> Sets:
    nodes, key, bits = _keys(parts)
    return nodes, np.bincount((key >> key.dtype.type(bits)).astype(np.int64), minlength=len(nodes)), (key & key.dtype.type((1 << bits) - 1)).astype(np.uint32)


def _received(frames: Iterator[pa.RecordBatch], seen: list[int] | None = None) -> dict[int, list[Sets]]:
    """Sets by code, united whenever four times ``FILL`` have come in, or twice what a union has left; ``seen`` gets the reads that came in."""
    sets: dict[int, list[Sets]] = {}
    held: dict[int, int] = {}
    limit: dict[int, int] = {}
    for kind, m, width, data in _rows(frames):
        part = _set_of(m, width, data)
        sets.setdefault(kind, []).append(part)
        if seen is not None:
            seen[0] += len(part[2])
        held[kind] = held.get(kind, 0) + len(part[2])
        if held[kind] > limit.get(kind, 4 * FILL):
            sets[kind] = [_union(sets[kind])]
            held[kind] = len(sets[kind][0][2])
            limit[kind] = max(4 * FILL, 2 * held[kind])
    return sets


def unite(n: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """One set for each node of a bucket, and a tally."""

    def run(frames):
        seen, left = [0], 0
        for code, parts in _received(frames, seen).items():
            nodes, counts, numbers = _union(parts)
            left += len(numbers)
            yield from _messages(code, nodes, np.cumsum(counts) - counts, counts, numbers, n)
        yield _blocks([(0, TALLY, 0, 0, struct.pack(">qq", seen[0], left))])

    return run


def rebucket(n: int, shift: int = 0) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The same sets in ``n`` buckets."""

    def run(frames):
        for kind, m, width, data in _rows(frames):
            ids, counts, numbers = _set_of(m, width, data)
            yield from _messages(kind, ids, np.cumsum(counts) - counts, counts, numbers, n, shift)

    return run


def totals(frames: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A tally of a bucket, without its union's sets."""
    seen = [0]
    sets = _received(frames, seen)
    left = sum(len(_keys(sets.pop(code))[1]) for code in list(sets))
    yield _blocks([(0, TALLY, 0, 0, struct.pack(">qq", seen[0], left))])


def tallied(blocks: DataFrame) -> DataFrame:
    """(received, kept) over all buckets."""
    number = lambda at: F.coalesce(F.sum(F.conv(F.hex(F.substring("data", at, 8)), 16, 10).cast("long")), F.lit(0))
    return blocks.where(F.col("kind") == TALLY).agg(number(1).alias("received"), number(9).alias("kept"))


def count(mod: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """(code, id, n): how many batches of each remainder by ``mod`` read a node."""

    def run(frames):
        for code, parts in _received(frames).items():
            nodes, key, bits = _keys(parts, mod > 1)
            n = _distinct_counts(nodes, key, bits) if mod == 1 else _by_remainder(nodes, key, bits, mod)
            yield from _counts(code, nodes, n, mod)

    return run


def _by_remainder(nodes: np.ndarray, key: np.ndarray, bits: int, mod: int) -> np.ndarray:
    group, value = (key >> key.dtype.type(bits)).astype(np.int64), key & key.dtype.type((1 << bits) - 1)
    return np.bincount(group * mod + (value % key.dtype.type(mod)).astype(np.int64), minlength=len(nodes) * mod)


def _counts(code: int, nodes: np.ndarray, n: np.ndarray, mod: int, *more: np.ndarray) -> Iterator[pa.RecordBatch]:
    for a in range(0, len(nodes), CHUNK):
        some = nodes[a : a + CHUNK]
        at = pa.array(np.arange(len(some) + 1, dtype=np.int32) * np.int32(mod))
        columns = [pa.array(np.full(len(some), code, np.int32)), pa.array(some), pa.ListArray.from_arrays(at, pa.array(n[a * mod : (a + len(some)) * mod].astype(np.int64))), *[pa.array(x[a : a + CHUNK].astype(np.int64)) for x in more]]
        yield pa.RecordBatch.from_arrays(columns, ["code", "id", "n", "visits"][: len(columns)])


def count_both(mod: int, shift: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """(code, id, n, visits): reads of the last hop by remainder, and how many different quotients by ``mod`` read a node at any hop.

    Sets of the hops before have ``shift`` added to their code.
    """

    def run(frames):
        sets = _received(frames)
        for code in sorted({c % shift for c in sets}):
            last, early = sets.pop(code, None), sets.pop(code + shift, [])
            halves = []
            n_nodes, n = np.zeros(0, np.int64), np.zeros(0, np.int64)
            if last is not None:
                n_nodes, key, bits = _keys(last)
                n = _by_remainder(n_nodes, key, bits, mod)
                size = np.diff(np.searchsorted(key, np.arange(len(n_nodes) + 1, dtype=np.uint64) << np.uint64(bits)))
                halves.append((n_nodes, size, (key & key.dtype.type((1 << bits) - 1)).astype(np.uint32) // np.uint32(mod)))
            halves += [(ids, counts, numbers.astype(np.uint32) // np.uint32(mod)) for ids, counts, numbers in early]
            nodes, key, bits = _keys(halves, False)
            reads = np.zeros((len(nodes), mod), np.int64)
            reads[np.searchsorted(nodes, n_nodes)] = n.reshape(-1, mod)
            yield from _counts(code, nodes, reads.reshape(-1), mod, _distinct_counts(nodes, key, bits))

    return run


def _ordered(dst: np.ndarray, src: np.ndarray, unique: bool) -> tuple[np.ndarray, np.ndarray]:
    """Edges by destination and source; once each where ``unique``."""
    if not len(dst):
        return dst, src
    d, s = int(dst.min()), int(src.min())
    bits = (int(src.max()) - s).bit_length()
    if bits + (int(dst.max()) - d).bit_length() <= 63:
        key = ((dst - d) << bits) | (src - s)
        key.sort()
        if unique:
            key = key[np.r_[True, key[1:] != key[:-1]]]
        return (key >> bits) + d, (key & ((1 << bits) - 1)) + s
    order = np.lexsort((src, dst))
    dst, src = dst[order], src[order]
    if unique:
        new = np.r_[True, (dst[1:] != dst[:-1]) | (src[1:] != src[:-1])]
        dst, src = dst[new], src[new]
    return dst, src


def _drawn(dst: np.ndarray, src: np.ndarray, fanout: int, prefix: bytes) -> tuple[np.ndarray, np.ndarray]:
    """The first ``fanout`` sources of each destination in md5 order; edges come and go by destination."""
    if not len(dst):
        return dst, src
    first = np.flatnonzero(np.r_[True, dst[1:] != dst[:-1]])
    size = np.diff(first, append=len(dst))
    if size.max() <= fanout:
        return dst, src
    over = np.flatnonzero(np.repeat(size > fanout, size))
    high, low = pair_digests(prefix, dst[over], src[over])
    size = size[size > fanout]
    group = np.repeat(np.arange(len(size)), size)
    bits = len(size).bit_length()
    key = (group.astype(np.uint64) << np.uint64(64 - bits)) | (high >> np.uint64(bits))
    order = np.argsort(key)
    if np.any(np.diff(key[order]) == 0):  # what is left of the digest does not decide
        order = np.lexsort((src[over], low, high, group))
    rank = np.arange(len(order)) - np.repeat(np.cumsum(size) - size, size)
    out = np.ones(len(dst), bool)
    out[over[order[rank >= fanout]]] = False
    return dst[out], src[out]


def expand(relations: Sequence[tuple[str, int, int, bool]], fanout: int, seed: int, epoch: int, hop: int, n: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The sets of a bucket's nodes sent along the edges they draw; ``relations``: (name, destination's code, source's code, edges may repeat)."""

    def settled(rel: int, parts: list[tuple[np.ndarray, np.ndarray]], ids: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Drawn edges by destination, of the destinations ``ids`` (in order) or of all."""
        name, _, _, repeats = relations[rel]
        dst, src = _ordered(*_joined(parts), repeats)
        if ids is not None and len(dst):
            first = np.flatnonzero(np.r_[True, dst[1:] != dst[:-1]])
            known = ids[np.minimum(np.searchsorted(ids, dst[first]), len(ids) - 1)] == dst[first]
            if not known.all():
                known = np.repeat(known, np.diff(first, append=len(dst)))
                dst, src = dst[known], src[known]
        return _drawn(dst, src, fanout, f"{seed}|{epoch}|{hop}|{name}|".encode())

    def run(frames):
        sets: dict[int, list[Sets]] = {}
        edges: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}
        held: dict[int, int] = {}
        limit: dict[int, int] = {}
        for kind, m, width, data in _rows(frames):
            if kind >= 0:
                sets.setdefault(kind, []).append(_set_of(m, width, data))
                continue
            rel, dtype = -1 - kind, np.uint32 if width == 4 else np.int64
            edges.setdefault(rel, []).append((np.frombuffer(data, dtype, m).astype(np.int64), np.frombuffer(data, dtype, m, m * width).astype(np.int64)))
            held[rel] = held.get(rel, 0) + m
            if held[rel] > limit.get(rel, 2 * FILL):  # the first of all are among the first of some
                edges[rel] = [settled(rel, edges[rel])]
                held[rel] = len(edges[rel][0][0])
                limit[rel] = max(2 * FILL, 2 * held[rel])
        at = {}
        for code, parts in sets.items():
            ids, counts, numbers = _union(parts)
            at[code] = ids, np.cumsum(counts) - counts, counts, numbers
        for rel in sorted(edges):
            _, code, source, _ = relations[rel]
            if code not in at:
                continue
            ids, starts, counts, numbers = at[code]
            dst, src = settled(rel, edges.pop(rel), ids)
            here = np.searchsorted(ids, dst)
            yield from _messages(source, src, starts[here], counts[here], numbers, n)

    return run


#: By the fanouts so far: the sets a hop reads, how many reads they have, and their number of buckets; the targets by ().
Kept = dict[tuple[int, ...], tuple[DataFrame, int, int]]


def degrees(relations: Sequence[tuple[str, int, int, bool]], mod: int, use: Callable[..., Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``use``: (code, ids, reads by remainder, edges of each node by relation) of a bucket's sets and edges."""

    def run(frames):
        sets: dict[int, list[Sets]] = {}
        edges: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}
        for kind, m, width, data in _rows(frames):
            if kind >= 0:
                sets.setdefault(kind, []).append(_set_of(m, width, data))
                continue
            dtype = np.uint32 if width == 4 else np.int64
            edges.setdefault(-1 - kind, []).append((np.frombuffer(data, dtype, m).astype(np.int64), np.frombuffer(data, dtype, m, m * width).astype(np.int64)))
        for code, parts in sets.items():
            ids, counts, numbers = _union(parts)
            by = np.bincount(np.repeat(np.arange(len(ids)) * mod, counts) + numbers % np.uint32(mod), minlength=len(ids) * mod).reshape(-1, mod)
            found = {}
            for rel in sorted(r for r in edges if relations[r][1] == code):
                dst, _ = _ordered(*_joined(edges.pop(rel)), relations[rel][3])
                here = np.minimum(np.searchsorted(ids, dst), len(ids) - 1)
                found[rel] = np.bincount(here[ids[here] == dst], minlength=len(ids))
            if found:
                yield from use(code, ids, by, found)

    return run


def _at_hop(graph: HeteroGraph, batch: DataFrame, fanouts: Sequence[int], hop: int, live: Sequence[Relation], use: Callable[..., Iterator[pa.RecordBatch]], schema: str, mod: int, kept: Kept, seed: int = 0, epoch: int = 0) -> DataFrame:
    """The sets that a hop starts from beside the edges of ``live`` into them."""
    known = codes(graph)
    if hop > 1:
        reached_by(graph, batch, fanouts, hop - 1, kept, seed, epoch)
        sets, _, n = kept[tuple(fanouts[: hop - 1])]
    else:
        targets, reads = _targets(batch, kept)
        n = bucket_count(reads * fanouts[0])
        sets = targets.mapInArrow(target_blocks(known[graph.target], n), BLOCKS)
    relations = [(r.name, known[r.dst], known[r.src], r in graph.repeated) for r in live]
    return reduce(DataFrame.unionByName, _all_blocks(graph, live, n), sets).repartitionById(n, F.col("bucket")).mapInArrow(degrees(relations, mod, use), schema)


def asked(graph: HeteroGraph, batch: DataFrame, fanouts: Sequence[int], hop: int, mod: int, kept: Kept) -> DataFrame:
    """(code, id, n, visits): the nodes with edges that a hop starts from, reads by remainder, and in ``visits`` how many edges a node draws over all relations."""
    live, fanout = live_relations(graph, hop)[-1], fanouts[hop - 1]

    def use(code, ids, by, found):
        drawn = sum(np.minimum(d, fanout) for d in found.values())
        some = drawn > 0
        yield from _counts(code, ids[some], by[some].reshape(-1), mod, drawn[some])

    return _at_hop(graph, batch, fanouts, hop, live, use, f"{COUNTS}, visits long", mod, kept)


def sent_partials(graph: HeteroGraph, batch: DataFrame, fanouts: Sequence[int], hop: int, owners: dict[str, int], mod: int, kept: Kept) -> int:
    """Partials of the nodes a hop starts from that a part reaches and that leave it; batch numbers modulo ``mod`` are the designated workers."""
    live = [r for r in live_relations(graph, hop)[-1] if r.name in owners]
    part = [owners[r.name] for r in live]

    def use(code, ids, by, found):
        rows = 0
        for q in sorted({part[rel] for rel in found}):
            reached = sum(d for rel, d in found.items() if part[rel] == q) > 0
            rows += int((by.sum(axis=1) - (by[:, q] if q < mod else 0))[reached].sum())
        yield _blocks([(0, TALLY, 0, 0, struct.pack(">qq", rows, 0))])

    return tallied(_at_hop(graph, batch, fanouts, hop, live, use, BLOCKS, mod, kept)).first()["received"]


def _targets(batch: DataFrame, kept: Kept) -> tuple[DataFrame, int]:
    if () not in kept:
        targets = stored(batch.select("id", F.col("batch_id").cast("long").alias("batch_id")), "batch")
        kept[()] = targets, targets.count(), 0
    return kept[()][:2]


def reached_by(graph: HeteroGraph, batch: DataFrame, fanouts: Sequence[int], hops: int, kept: Kept, seed: int = 0, epoch: int = 0) -> None:
    """Puts the sets that so many hops reach into ``kept``."""
    if tuple(fanouts[:hops]) not in kept:
        _sent(graph, batch, (*fanouts[:hops], 1), seed, epoch, kept)


def _sent(graph: HeteroGraph, batch: DataFrame, fanouts: Sequence[int], seed: int, epoch: int, kept: Kept | None = None, sources: Sequence[str] | None = None) -> tuple[DataFrame, Callable[[int], list[DataFrame]], int]:
    """Sets that the last hop sends (to nodes of the types ``sources``, or to all), those of the targets and the hops before it (with a shift of their codes), and the number of buckets.

    Hops in ``kept`` are not run again.
    """
    known, fanouts, kept = codes(graph), tuple(fanouts), {} if kept is None else kept
    batch, reads = _targets(batch, kept)
    n = bucket_count(reads * fanouts[0])
    sets, levels = batch.mapInArrow(target_blocks(known[graph.target], n), BLOCKS), []
    for hop, (fanout, live) in enumerate(zip(fanouts, live_relations(graph, len(fanouts)), strict=True), 1):
        if hop == len(fanouts) or fanouts[:hop] not in kept:
            if hop == len(fanouts) and sources is not None:
                live = [r for r in live if r.src in sources]
                sets = sets.where(F.col("kind").isin(sorted({known[r.dst] for r in live})))
            # fanouts are by relation, and a node draws along those into its type; few are used up
            to = bucket_count(reads * fanout * max(1, max(Counter(r.dst for r in live).values(), default=0) // 3))
            relations = [(r.name, known[r.dst], known[r.src], r in graph.repeated) for r in live]
            sent = reduce(DataFrame.unionByName, _all_blocks(graph, live, n), sets).repartitionById(n, F.col("bucket")).mapInArrow(expand(relations, fanout, seed, epoch, hop, to), BLOCKS)
            if hop == len(fanouts):
                n = to
                break
            united = stored(sent.repartitionById(to, F.col("bucket")).mapInArrow(unite(to), BLOCKS), "reads")
            kept[fanouts[:hop]] = united, tallied(united).first()["kept"], to
        sets, reads, n = kept[fanouts[:hop]]
        levels.append(sets)

    def early(shift: int) -> list[DataFrame]:
        return [batch.mapInArrow(target_blocks(known[graph.target], n, shift), BLOCKS), *[x.mapInArrow(rebucket(n, shift), BLOCKS) for x in levels]]

    return sent, early, n


def last_hop(graph: HeteroGraph, batch: DataFrame, fanouts: Sequence[int], seed: int = 0, epoch: int = 0, kept: Kept | None = None) -> DataFrame:
    """(edges, inputs): edges of the last hop over all batches, which are the reads that it sends, and its distinct input rows."""
    kept = {} if kept is None else kept
    with shuffles_removed(graph.spark):
        if tuple(fanouts) in kept:
            found = tallied(kept[tuple(fanouts)][0])
        else:
            sent, _, n = _sent(graph, batch, fanouts, seed, epoch, kept)
            found = tallied(sent.repartitionById(n, F.col("bucket")).mapInArrow(totals, BLOCKS))
        return graph.spark.createDataFrame([tuple(found.first())], "edges long, inputs long")


def read_counts(graph: HeteroGraph, batch: DataFrame, fanouts: Sequence[int], seed: int = 0, epoch: int = 0, mod: int = 1, last_only: bool = False, kept: Kept | None = None, sources: Sequence[str] | None = None) -> DataFrame:
    """(code, id, n): in how many batches, by remainder of the batch's number by ``mod``, a node is read at any hop, or at the last one only (and of the types ``sources``)."""
    sent, early, n = _sent(graph, batch, fanouts, seed, epoch, kept, sources)
    if not last_only:
        sent = reduce(DataFrame.unionByName, early(0), sent)
    return sent.repartitionById(n, F.col("bucket")).mapInArrow(count(mod), COUNTS)


def reads_and_visits(graph: HeteroGraph, batch: DataFrame, fanouts: Sequence[int], mod: int, seed: int = 0, epoch: int = 0) -> DataFrame:
    """(code, id, n, visits) of batches split by worker, number * ``mod`` + worker: reads of the last hop by worker, and in how many whole batches a node is read at any hop.

    A draw does not depend on the batch, so one pass over the same samples gives both.
    """
    sent, early, n = _sent(graph, batch, fanouts, seed, epoch)
    return reduce(DataFrame.unionByName, early(len(codes(graph))), sent).repartitionById(n, F.col("bucket")).mapInArrow(count_both(mod, len(codes(graph))), f"{COUNTS}, visits long")


def visits(graph: HeteroGraph, batch: DataFrame, fanouts: Sequence[int], seed: int = 0, epoch: int = 0) -> DataFrame:
    """(type, id, visits): in how many batches a node is read, at any hop."""
    return read_counts(graph, batch, fanouts, seed, epoch).select(type_name(graph).alias("type"), "id", F.col("n")[0].alias("visits"))


def split_counts(counts: DataFrame, graph: HeteroGraph, part: DataFrame, held: DataFrame | None = None) -> DataFrame:
    """(type, local, cache, remote): reads by batches whose number's remainder is the node's part, and by others from a cache (type, id) or from another part."""
    at = counts.join(coded(part, graph), ["code", "id"])
    at = at.join(coded(held, graph).withColumn("held", F.lit(True)), ["code", "id"], "left") if held is not None else at.withColumn("held", F.lit(None).cast("boolean"))
    own = F.get("n", F.col("part"))
    far = F.aggregate("n", F.lit(0).cast("long"), lambda s, x: s + x) - own
    total = lambda x: F.coalesce(F.sum(x), F.lit(0)).cast("long")
    sums = at.groupBy("code").agg(total(own).alias("local"), total(F.when(F.col("held"), far)).alias("cache"), total(F.when(F.col("held").isNull(), far)).alias("remote"))
    return sums.select(type_name(graph).alias("type"), "local", "cache", "remote")
