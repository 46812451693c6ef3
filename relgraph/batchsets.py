"""Which batches read a node, as sets instead of rows.

A sampled edge is a function of (seed, epoch, hop, relation, destination, source) and not of the batch.  So each hop draws its edges once for
all batches, and a source is read by the union of its destinations' batches.  The sets travel as packed 16-bit numbers, cut in blocks of
``BLOCK`` batches; the rows (batch, type, id) of a whole epoch, some hundred thousand for each batch, are never made.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .graph import HeteroGraph, Relation
from .sources.folders import stored

BLOCK = 16_384
#: Elements of sets that a task handles at once.
SLICE = 1 << 21
SETS = "code int, id long, block int, reads binary"
COUNTS = "code int, id long, n array<long>"
NUMBER = np.dtype(">u2")


def codes(graph: HeteroGraph) -> dict[str, int]:
    return {t: i for i, t in enumerate(sorted(graph.types))}


def type_name(graph: HeteroGraph, code: str = "code") -> Column:
    return F.element_at(F.array(*[F.lit(t) for t in sorted(graph.types)]), F.col(code) + 1)


def coded(frame: DataFrame, graph: HeteroGraph) -> DataFrame:
    """(code, ...) of (type, ...)."""
    known = codes(graph)
    pairs = [x for t, c in known.items() for x in (F.lit(t), F.lit(c))]
    return frame.withColumn("code", F.create_map(*pairs)[F.col("type")]).drop("type")


def start(graph: HeteroGraph, batch: DataFrame) -> DataFrame:
    """The sets of the targets themselves."""
    return batch.select(F.lit(codes(graph)[graph.target]).alias("code"), F.col("id"), F.floor(F.col("batch_id") / BLOCK).cast("int").alias("block"), F.unhex(F.lpad(F.hex(F.pmod("batch_id", F.lit(BLOCK))), 4, "0")).alias("reads"))


def unpacked(reads: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Ends and numbers of packed sets."""
    if not len(reads):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    _, ends, data = reads.buffers()
    at = np.frombuffer(ends, np.int64 if pa.types.is_large_binary(reads.type) else np.int32)[reads.offset : reads.offset + len(reads) + 1].astype(np.int64) // NUMBER.itemsize
    return at[1:] - at[0], np.frombuffer(data, NUMBER, int(at[-1]))[at[0] :].astype(np.int64)


def packed(ends: np.ndarray, numbers: np.ndarray) -> pa.Array:
    at = (np.r_[0, ends] * NUMBER.itemsize).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(ends), [None, pa.py_buffer(at), pa.py_buffer(numbers.astype(NUMBER).tobytes())])


def _all_edges(graph: HeteroGraph, live: Sequence[Relation]) -> DataFrame:
    known = codes(graph)
    parts = [graph.edges[r].select("dst", F.lit(known[r.dst]).alias("dst_code"), F.lit(i).alias("rel"), "src") for i, r in enumerate(live)]
    return reduce(DataFrame.unionByName, parts)


def drawn(graph: HeteroGraph, live: Sequence[Relation], hop: int, fanout: int | None, seed: int, epoch: int) -> DataFrame:
    """(dst, dst_code, code, id): the sources that a destination draws at a hop, the same that ``sample_khop`` draws."""
    near = _all_edges(graph, live).repartition("dst", "dst_code")
    names, sources = (F.array(*[F.lit(x) for x in xs]) for xs in ([r.name for r in live], [codes(graph)[r.src] for r in live]))
    if fanout is not None:
        near = near.withColumn("_n", F.count(F.lit(1)).over(Window.partitionBy("dst", "dst_code", "rel")))  # only what is over the fanout needs its key
        key = F.when(F.col("_n") > fanout, F.unhex(F.md5(F.concat_ws("|", F.lit(seed), F.lit(epoch), F.lit(hop), F.element_at(names, F.col("rel") + 1), "dst", "src").cast("binary"))))
        ranked = near.withColumn("_key", key).withColumn("_rank", F.row_number().over(Window.partitionBy("dst", "dst_code", "rel").orderBy("_key", "src")))
        near = ranked.where(F.col("_rank") <= fanout)
    return near.select("dst", "dst_code", F.element_at(sources, F.col("rel") + 1).alias("code"), F.col("src").alias("id"))


def drawn_counts(graph: HeteroGraph, live: Sequence[Relation], fanout: int | None) -> DataFrame:
    """(id, code, n): how many edges a destination draws over all relations."""
    n = _all_edges(graph, live).groupBy("dst", "dst_code", "rel").agg(F.count(F.lit(1)).alias("n"))
    if fanout is not None:
        n = n.withColumn("n", F.least("n", F.lit(fanout)))
    return n.groupBy(F.col("dst").alias("id"), F.col("dst_code").alias("code")).agg(F.sum("n").alias("n"))


def _next(sets: DataFrame, edges: DataFrame) -> DataFrame:
    at = sets.select(F.col("id").alias("dst"), F.col("code").alias("dst_code"), "block", "reads")
    return edges.join(at.hint("merge"), ["dst", "dst_code"]).select("code", "id", "block", "reads")


def _merge(frames: Iterator[pa.RecordBatch], mod: int | None) -> Iterator[pa.RecordBatch]:
    """Unions over rows sorted by (id, code); the last node of a slice is held back, as it may go on."""
    held = None

    def emit(code, ids, key):
        group, value = key >> 40, key & ((1 << 40) - 1)
        if mod is not None:
            n = np.bincount(group if mod == 1 else group * mod + value % mod, minlength=len(ids) * mod)
            at = pa.array(np.arange(len(ids) + 1, dtype=np.int32) * mod)
            return pa.RecordBatch.from_arrays([pa.array(code, pa.int32()), pa.array(ids, pa.int64()), pa.ListArray.from_arrays(at, pa.array(n, pa.int64()))], ["code", "id", "n"])
        block = value // BLOCK
        first = np.flatnonzero(np.r_[True, (group[1:] != group[:-1]) | (block[1:] != block[:-1])]) if len(key) else np.zeros(0, np.int64)
        reads = packed(np.r_[first[1:], len(key)] if len(key) else first, value % BLOCK)
        return pa.RecordBatch.from_arrays([pa.array(code[group[first]], pa.int32()), pa.array(ids[group[first]], pa.int64()), pa.array(block[first], pa.int32()), reads], ["code", "id", "block", "reads"])

    for frame in frames:
        ends, numbers = unpacked(frame.column(3))
        begin = 0
        while begin < frame.num_rows:
            done = ends[begin - 1] if begin else 0
            end = max(begin + 1, int(np.searchsorted(ends, done + SLICE, "right")))
            code, ids, block = (frame.column(i).slice(begin, end - begin).to_numpy(zero_copy_only=False) for i in range(3))
            sizes = np.diff(ends[begin:end], prepend=done)
            values = np.repeat(block.astype(np.int64) * BLOCK, sizes) + numbers[done : ends[end - 1]]
            begin = end
            new = np.r_[True, (ids[1:] != ids[:-1]) | (code[1:] != code[:-1])]
            group = np.cumsum(new) - 1
            code, ids = code[new], ids[new]
            key = (np.repeat(group, sizes) << 40) | values
            if held is not None:
                if (held[0], held[1]) == (code[0], ids[0]):
                    key = np.concatenate([held[2], key])
                else:
                    yield emit(np.array([held[0]]), np.array([held[1]]), held[2])
            key.sort()
            key = key[np.r_[True, key[1:] != key[:-1]]] if len(key) else key
            last = int(np.searchsorted(key, (len(ids) - 1) << 40))
            if len(ids) > 1:
                yield emit(code[:-1], ids[:-1], key[:last])
            held = (code[-1], ids[-1], key[last:] & ((1 << 40) - 1))
    if held is not None:
        yield emit(np.array([held[0]]), np.array([held[1]]), held[2])


def union(rows: DataFrame) -> DataFrame:
    """One set for each node and block."""
    return rows.repartition("id", "code").sortWithinPartitions("id", "code").select("code", "id", "block", "reads").mapInArrow(lambda it: _merge(it, None), SETS)


def counted(rows: DataFrame, mod: int = 1) -> DataFrame:
    """(code, id, n): how many batches of each remainder by ``mod`` read a node."""
    return rows.repartition("id", "code").sortWithinPartitions("id", "code").select("code", "id", "block", "reads").mapInArrow(lambda it: _merge(it, mod), COUNTS)


def live_relations(graph: HeteroGraph, hops: int) -> list[list[Relation]]:
    """By hop, the relations that lead to a type of the frontier."""
    reached, out = {graph.target}, []
    for _ in range(hops):
        out.append([r for r in graph.relations if r.dst in reached])
        reached = {r.src for r in out[-1]}
    return out


def levels(graph: HeteroGraph, batch: DataFrame, fanouts: Sequence[int | None], seed: int = 0, epoch: int = 0) -> list[DataFrame]:
    """Sets of the targets and of the nodes that each hop reads; all but the last are one row for each node and block, those between are stored, the last has a row for each edge."""
    out = [start(graph, batch)]
    for hop, (fanout, live) in enumerate(zip(fanouts, live_relations(graph, len(fanouts)), strict=True), 1):
        rows = _next(out[-1], drawn(graph, live, hop, fanout, seed, epoch))
        out.append(stored(union(rows), "reads") if hop < len(fanouts) else rows)
    return out


def visits(graph: HeteroGraph, batch: DataFrame, fanouts: Sequence[int | None], seed: int = 0, epoch: int = 0) -> DataFrame:
    """(type, id, visits): in how many batches a node is read, at any hop."""
    rows = reduce(DataFrame.unionByName, levels(graph, batch, fanouts, seed, epoch))
    return counted(rows).select(type_name(graph).alias("type"), "id", F.col("n")[0].alias("visits"))


def _total(counts: Column) -> Column:
    return F.aggregate(counts, F.lit(0).cast("long"), lambda s, x: s + x)


def remote_counts(sets: DataFrame, part: DataFrame, graph: HeteroGraph, p: int) -> DataFrame:
    """(code, id, n_remote): batches that read a node and belong to another part; batch numbers modulo ``p`` are their workers."""
    return remote_of(counted(sets, p), part, graph)


def remote_of(counts: DataFrame, part: DataFrame, graph: HeteroGraph) -> DataFrame:
    """The same from counts (code, id, n) by worker, with what else they have."""
    more = [c for c in counts.columns if c not in ("code", "id", "n")]
    return counts.join(coded(part, graph), ["id", "code"]).select("code", "id", (_total(F.col("n")) - F.get("n", F.col("part"))).alias("n_remote"), *more)


def asked_sum(asked: DataFrame, part: DataFrame, graph: HeteroGraph, id_bytes: int, edge_bytes: int) -> DataFrame:
    """(bytes) of a hop from its frontier (code, id, n, visits), whose ``visits`` are the edges a node draws."""
    total = F.sum(F.col("n_remote") * (id_bytes + edge_bytes * F.col("visits")))
    return remote_of(asked, part, graph).agg(F.coalesce(total, F.lit(0)).cast("long").alias("bytes"))


def asked_bytes(graph: HeteroGraph, reads: Sequence[DataFrame], part: DataFrame, fanouts: Sequence[int | None], p: int, id_bytes: int, edge_bytes: int) -> DataFrame:
    """(hop, bytes): ids of remote frontier nodes asked for, and edges returned from remote parts."""
    out = []
    for hop, (live, fanout) in enumerate(zip(live_relations(graph, len(fanouts)), fanouts, strict=True), 1):
        far = remote_counts(reads[hop - 1], part, graph, p).join(drawn_counts(graph, live, fanout), ["id", "code"])
        total = F.sum(F.col("n_remote") * (id_bytes + edge_bytes * F.col("n")))
        out.append(far.agg(F.coalesce(total, F.lit(0)).cast("long").alias("bytes")).select(F.lit(hop).alias("hop"), "bytes"))
    return reduce(DataFrame.unionByName, out)


def sent_partials(graph: HeteroGraph, sets: DataFrame, live: Sequence[Relation], owners: dict[str, int], p: int) -> DataFrame:
    """(rows): partials of destinations that a part reaches and that leave it; batch numbers modulo ``p`` are the designated workers."""
    mine = [r for r in live if r.name in owners]
    owner = F.element_at(F.array(*[F.lit(owners[r.name]) for r in mine]), F.col("rel") + 1)
    reached = _all_edges(graph, mine).select(F.col("dst").alias("id"), F.col("dst_code").alias("code"), owner.alias("part_id")).distinct()
    gone = reached.join(counted(sets, p), ["id", "code"])
    return gone.agg(F.coalesce(F.sum(_total(F.col("n")) - F.get("n", F.col("part_id"))), F.lit(0)).alias("rows"))


def last_hop(graph: HeteroGraph, batch: DataFrame, fanouts: Sequence[int | None], kept: dict | None = None) -> DataFrame:
    """(edges, inputs): edges of the last hop over all batches, and its distinct input rows; ``kept`` holds hops for runs over the same batches whose fanouts begin alike."""
    if None not in fanouts:
        from . import readcounts

        return readcounts.last_hop(graph, batch, fanouts, kept=kept)
    reads, live = levels(graph, batch, fanouts), live_relations(graph, len(fanouts))[-1]
    edges = counted(reads[-2]).join(drawn_counts(graph, live, fanouts[-1]).withColumnRenamed("n", "edges"), ["id", "code"]).agg(F.coalesce(F.sum(F.col("n")[0] * F.col("edges")), F.lit(0)).alias("edges"))
    return edges.crossJoin(counted(reads[-1]).agg(F.coalesce(F.sum(F.col("n")[0]), F.lit(0)).alias("inputs")))
