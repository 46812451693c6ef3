"""Exact accounting: boundary nodes, cut edges, exchanged bytes, storage, balance, accuracy, and a stage timer."""

from __future__ import annotations

import time
from collections import defaultdict
from contextlib import contextmanager
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import HeteroGraph
from ..partition.nodes import tagged_edges
from ..partition.schema_tree import Plan

ID_BYTES, EDGE_BYTES, FLOAT_BYTES = 8, 16, 4


def cut_edges(graph: HeteroGraph, part: DataFrame) -> DataFrame:
    """(relation, n_edges, n_cut)."""
    return tagged_edges(graph, part).groupBy("relation").agg(F.count(F.lit(1)).alias("n_edges"), F.count_if(F.col("src_part") != F.col("dst_part")).alias("n_cut"))


def boundary_nodes(graph: HeteroGraph, part: DataFrame) -> DataFrame:
    """(part, n_boundary): nodes with a neighbour in another part."""
    far = tagged_edges(graph, part).where("src_part <> dst_part")
    ends = far.select(F.explode(F.array(F.struct(F.col("src_part").alias("part"), F.col("src_type").alias("type"), F.col("src").alias("id")), F.struct(F.col("dst_part").alias("part"), F.col("dst_type").alias("type"), F.col("dst").alias("id")))).alias("e")).select("e.*")
    return ends.distinct().groupBy("part").agg(F.count(F.lit(1)).alias("n_boundary"))


def comm_volume(graph: HeteroGraph, part: DataFrame) -> DataFrame:
    """(part, volume): for each node the number of other parts among its neighbours."""
    far = tagged_edges(graph, part).where("src_part <> dst_part")
    both = far.select("src_part", "src_type", "src", "dst_part").unionByName(far.select(F.col("dst_part").alias("src_part"), F.col("dst_type").alias("src_type"), F.col("dst").alias("src"), F.col("src_part").alias("dst_part")))
    return both.distinct().groupBy(F.col("src_part").alias("part")).agg(F.count(F.lit(1)).alias("volume"))


def keyed_by_worker(batch: DataFrame, part: DataFrame, target: str, p: int) -> DataFrame:
    """Batches split by the worker that owns the target: batch_id becomes batch_id * p + worker."""
    own = part.where(F.col("type") == target).select("id", "part")
    return batch.join(own, "id").select((F.col("batch_id") * p + F.col("part")).alias("batch_id"), "id")


def remote(frame: DataFrame, part: DataFrame, type_col: str, id_col: str, p: int) -> DataFrame:
    tags = part.select(F.col("type").alias(type_col), F.col("id").alias(id_col), "part")
    return frame.join(tags, [type_col, id_col]).where(F.col("part") != F.pmod("batch_id", F.lit(p)))


def sample_bytes(hops: list[DataFrame], part: DataFrame, p: int) -> DataFrame:
    """(hop, bytes): ids of remote frontier nodes asked for, and edges returned from remote parts."""
    out = []
    for hop, block in enumerate(hops, 1):
        far = remote(block, part, "dst_type", "dst", p)
        asked = far.select("batch_id", "dst_type", "dst").distinct().agg((F.count(F.lit(1)) * ID_BYTES).alias("b"))
        edges = far.agg((F.count(F.lit(1)) * EDGE_BYTES).alias("b"))
        out.append(asked.unionByName(edges).agg(F.sum("b").cast("long").alias("bytes")).select(F.lit(hop).alias("hop"), "bytes"))
    return reduce(DataFrame.unionByName, out)


def feature_bytes(last_hop: DataFrame, part: DataFrame, graph: HeteroGraph, p: int) -> DataFrame:
    """(type, n_remote, bytes, gradient_bytes): distinct remote input rows of each batch, and gradients returned for learnable ones."""
    inputs = last_hop.select("batch_id", F.col("src_type").alias("type"), F.col("src").alias("id")).distinct()
    return row_bytes(remote(inputs, part, "type", "id", p).groupBy("type").agg(F.count(F.lit(1)).alias("n_remote")), graph)


def row_bytes(counts: DataFrame, graph: HeteroGraph) -> DataFrame:
    """The same of counted rows (type, n_remote)."""
    widths = graph.spark.createDataFrame([(t.name, t.dim * t.elem_bytes, t.dim * FLOAT_BYTES if t.learnable else 0) for t in graph.types.values()], "type string, row long, back long")
    return counts.join(F.broadcast(widths), "type").select("type", "n_remote", (F.col("n_remote") * F.col("row")).alias("bytes"), (F.col("n_remote") * F.col("back")).alias("gradient_bytes"))


def partial_bytes(messages: DataFrame, hidden: int, designated: str = "pmod(batch_id, p)") -> DataFrame:
    """(layer, rows, bytes) of partials (batch_id, layer, part_id, dst, p) that leave their part, and of the gradients that come back."""
    gone = messages.where(f"part_id <> {designated}")
    return gone.groupBy("layer").agg(F.count(F.lit(1)).alias("rows"), (F.count(F.lit(1)) * (2 * hidden * FLOAT_BYTES)).alias("bytes"))


def gradient_bytes(parameters: int, sharers: int, steps: int) -> int:
    """Ring all-reduce over the workers that share parameters."""
    return 2 * (sharers - 1) * parameters * FLOAT_BYTES * steps if sharers > 1 else 0


def reduction(ours: float, baseline: float) -> float:
    return 1 - ours / baseline


def storage_plan(plan: Plan, graph: HeteroGraph) -> list[tuple[int, int, int, int, int]]:
    """(part, topology, features, learnable, book) bytes of a schema-tree plan; features of a type are held once by every part that reads it."""
    out = []
    for part, n_rel, _, edges in plan.stats():
        types = {t for n in plan.relations[part] for t in plan.meta.links[n][:2]}
        features = sum(plan.meta.nodes[t] * graph.types[t].dim * graph.types[t].elem_bytes for t in types if not graph.types[t].learnable)
        learnable = sum(plan.meta.nodes[t] * graph.types[t].row_bytes for t in types if graph.types[t].learnable)
        out.append((part, edges * EDGE_BYTES, features, learnable, n_rel * ID_BYTES))
    return out


def storage_nodes(graph: HeteroGraph, part: DataFrame) -> DataFrame:
    """(part, topology, features, learnable, book) bytes of an edge-cut partition with halo edges and type columns."""
    from ..partition.nodes import with_halo

    widths = graph.spark.createDataFrame([(t.name, 0 if t.learnable else t.dim * t.elem_bytes, t.row_bytes if t.learnable else 0) for t in graph.types.values()], "type string, f long, l long")
    edges = with_halo(graph, part).groupBy("part").agg((F.count(F.lit(1)) * (EDGE_BYTES + 1)).alias("topology"))
    rows = part.join(F.broadcast(widths), "type").groupBy("part").agg(F.sum("f").alias("features"), F.sum("l").alias("learnable"), (F.count(F.lit(1)) * (ID_BYTES + 1)).alias("book"))
    return edges.join(rows, "part").select("part", "topology", "features", "learnable", "book")


def balance(loads: DataFrame, value: str) -> DataFrame:
    return loads.agg(F.max(value).alias("largest"), F.sum(value).alias("total"), F.round(F.max(value) / F.avg(value), 6).alias("ratio"))


def max_abs_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """(n, diff) over (id, h) rows of two executions."""
    both = a.select("id", F.posexplode("h").alias("dim", "x")).join(b.select("id", F.posexplode("h").alias("dim", "y")), ["id", "dim"])
    return both.agg(F.count(F.lit(1)).alias("n"), F.round(F.max(F.abs(F.col("x") - F.col("y"))), 9).alias("diff"))


class StageTimer:
    """Seconds by stage over an epoch."""

    def __init__(self):
        self.seconds: dict[str, float] = defaultdict(float)

    @contextmanager
    def stage(self, name: str):
        began = time.perf_counter()
        try:
            yield
        finally:
            self.seconds[name] += time.perf_counter() - began

    def share(self, *names: str) -> float:
        total = sum(self.seconds.values())
        return sum(self.seconds[n] for n in names) / total if total else 0.0


def speedup(baseline_seconds: float, seconds: float) -> float:
    return baseline_seconds / seconds
