"""Mini-batches and k-hop neighbour sampling.

A sample is a pure function of (seed, epoch, hop, relation, destination, source): ranks are md5 of those, so retries, speculative tasks and
any partitioning draw the same neighbours, which equality of executions needs.  Blocks of a whole epoch come from one plan.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Callable, Iterable, Iterator, Sequence
from concurrent.futures import ThreadPoolExecutor
from functools import reduce
from itertools import islice
from typing import TypeVar

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import batchsets, readcounts
from .graph import HeteroGraph
from .partition.nodes import hash_int
from .sources.folders import stored


Item = TypeVar("Item")
#: Bits of ``hash_int``.
HASH_BITS = 32


def split_of(node_id: Column) -> Column:
    """train / valid / test by hash: 8 : 1 : 1."""
    k = F.pmod(hash_int(F.lit("split"), node_id), F.lit(10))
    return F.when(k < 8, "train").when(k == 8, "valid").otherwise("test")


def batches(targets: DataFrame, size: int = 1024, seed: int = 0, epoch: int = 0) -> DataFrame:
    """(batch_id, id): targets in hash order, ``size`` at a time."""
    hashed = targets.select("id", hash_int(F.lit(seed), F.lit(epoch), F.col("id")).alias("_hash"))
    placed = hashed.select("id", F.shiftright("_hash", HASH_BITS - 10).cast("int").alias("_bucket"), (F.col("_hash") * 1_000_003 + F.pmod("id", F.lit(1_000_003))).alias("_key"))
    # ranks within a bucket of hashes are kept, so that a target is hashed and sorted once
    ranked = stored(placed.select("id", "_bucket", F.row_number().over(Window.partitionBy("_bucket").orderBy("_key")).alias("_rank")), "ranks")
    counts = ranked.groupBy("_bucket").agg(F.count(F.lit(1)).alias("_n"))
    before = counts.select("_bucket", (F.sum("_n").over(Window.partitionBy(F.lit(0)).orderBy("_bucket")) - F.col("_n")).alias("_before"))
    return ranked.join(F.broadcast(before), "_bucket").select(F.floor((F.col("_before") + F.col("_rank") - 1) / size).cast("long").alias("batch_id"), "id")


def designated_worker(batch_id: Column, p: int, seed: int = 0) -> Column:
    return F.pmod(hash_int(F.lit(seed), F.lit("designated"), batch_id), F.lit(p)).cast("int")


def split_even(batch: DataFrame, n: int) -> DataFrame:
    """(batch_id, id, device): the targets of a batch dealt evenly to n devices."""
    return batch.withColumn("device", F.ntile(n).over(Window.partitionBy("batch_id").orderBy("id")) - 1)


def sample_hop(edges: DataFrame, relation: str, frontier: DataFrame, fanout: int | None, seed: int, epoch: int, hop: int) -> DataFrame:
    """(batch_id, src, dst): at most ``fanout`` sources for each destination of the frontier (batch_id, id)."""
    wanted = frontier.select("batch_id", F.col("id").alias("dst"))
    near = edges.join(wanted.select("dst").distinct(), "dst", "left_semi")
    if fanout is not None:
        key = F.md5(F.concat_ws("|", F.lit(seed), F.lit(epoch), F.lit(hop), F.lit(relation), F.col("dst"), F.col("src")).cast("binary"))
        near = near.withColumn("_key", key).withColumn("_rank", F.row_number().over(Window.partitionBy("dst").orderBy("_key", "src"))).where(F.col("_rank") <= fanout)
    return near.join(wanted, "dst").select("batch_id", "src", "dst")


def sample_khop(graph: HeteroGraph, batch: DataFrame, fanouts: Sequence[int | None] = (25, 20), seed: int = 0, epoch: int = 0, scope: str = "per_relation", relations: Sequence[str] | None = None, keep: bool = True, store: bool = False) -> list[DataFrame]:
    """One frame for each hop: (batch_id, relation, src_type, dst_type, src, dst).

    ``keep`` persists all hops but the last; ``store`` writes every hop once in the shared folder instead.  ``scope``: a fanout for each relation, or one ``total`` over all relations of a destination.
    """
    frontier, reached = batch.select("batch_id", F.lit(graph.target).alias("dst_type"), F.col("id").alias("dst")), {graph.target}
    hops = []
    for hop, fanout in enumerate(fanouts, 1):
        live = [r for r in graph.relations if r.dst in reached and (relations is None or r.name in relations)]
        # one join and one ranking over the slices this hop can use, instead of one for each
        near = graph.only(live).long_edges().join(frontier.select("dst_type", "dst").distinct(), ["dst_type", "dst"], "left_semi")
        key = F.md5(F.concat_ws("|", F.lit(seed), F.lit(epoch), F.lit(hop), "relation", "dst", "src").cast("binary"))
        if fanout is not None:
            group = ["relation", "dst"] if scope == "per_relation" else ["dst_type", "dst"]
            near = near.withColumn("_rank", F.row_number().over(Window.partitionBy(*group).orderBy(key, "relation", "src"))).where(F.col("_rank") <= fanout)
        block = near.join(frontier, ["dst_type", "dst"]).select("batch_id", "relation", "src_type", "dst_type", "src", "dst")
        if store:
            block = stored(block, "hop")
        elif keep and hop < len(fanouts):
            block = block.persist()  # read by the next hop and by what counts this one; the caller unpersists it
        hops.append(block)
        reached = {r.src for r in live}
        frontier = block.select("batch_id", F.col("src_type").alias("dst_type"), F.col("src").alias("dst")).distinct()
    return hops


def sample_metapath(graph: HeteroGraph, batch: DataFrame, path: Sequence[str], fanouts: Sequence[int | None], seed: int = 0, epoch: int = 0) -> list[DataFrame]:
    """Sampling along one metapath, relations from the root outwards."""
    frontier, out = batch, []
    for hop, (name, fanout) in enumerate(zip(path, fanouts, strict=True), 1):
        r = graph.relation(name)
        got = sample_hop(graph.edges[r], name, frontier, fanout, seed, epoch, hop)
        out.append(got.select("batch_id", F.lit(name).alias("relation"), F.lit(r.src).alias("src_type"), F.lit(r.dst).alias("dst_type"), "src", "dst"))
        frontier = got.select("batch_id", F.col("src").alias("id")).distinct()
    return out


def presample_trace(graph: HeteroGraph, batch: DataFrame, fanouts: Sequence[int | None] = (25, 20), seed: int = 0, epoch: int = 0) -> DataFrame:
    """(step, type, id): the nodes each batch of an epoch reads, at any hop, once."""
    hops = sample_khop(graph, batch, fanouts, seed, epoch, keep=False)
    reads = [batch.select("batch_id", F.lit(graph.target).alias("type"), "id")] + [h.select("batch_id", F.col("src_type").alias("type"), F.col("src").alias("id")) for h in hops]
    return reduce(DataFrame.unionByName, reads).distinct().withColumnRenamed("batch_id", "step")


def presample(graph: HeteroGraph, batch: DataFrame, fanouts: Sequence[int | None] = (25, 20), seed: int = 0, epoch: int = 0) -> DataFrame:
    """(type, id, visits): in how many batches of an epoch a node is read, at any hop."""
    return (batchsets if None in fanouts else readcounts).visits(graph, batch, fanouts, seed, epoch)


def prefetch(make: Iterable[Callable[[], Item]], depth: int = 2) -> Iterator[Item]:
    """Results of ``make`` in order, with up to ``depth`` of them prepared in the background while the caller works on one.

    Sampling the next batch while one trains changes no result: samples are functions of their seed.
    """
    with ThreadPoolExecutor(max_workers=depth) as pool:
        todo, running = iter(make), deque()
        for job in islice(todo, depth):
            running.append(pool.submit(job))
        while running:
            done = running.popleft().result()
            for job in islice(todo, 1):
                running.append(pool.submit(job))
            yield done
