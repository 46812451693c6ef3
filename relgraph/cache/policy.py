"""Type-aware feature cache: pre-sampled visits, miss penalty by type, budget split, fill by hotness, lookups and baselines.

A part's cache is a byte budget over rows of all types it reads.  Contents stay fixed in training; a learnable row has one owner slot, so
it is never replicated.
"""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..graph import HeteroGraph, NodeType, dense_numbers
from ..sources.folders import stored

#: Analytic profile of a transfer: a fixed cost and a cost for each byte.
ALPHA, BETA = 1.0, 1 / 256


def miss_penalty(types: dict[str, NodeType], alpha: float = ALPHA, beta: float = BETA) -> dict[str, float]:
    """Time for each cached byte: a read, and for learnable rows a write too, of the row with its optimizer states."""
    return {t.name: (2 if t.learnable else 1) * (alpha + beta * t.row_bytes) / t.row_bytes for t in types.values()}


def measured_penalty(samples: list[tuple[int, float]], row_bytes: int, learnable: bool) -> float:
    """The same from timed probes (rows, seconds): least squares for the cost of a row."""
    n = len(samples)
    mx, my = sum(r for r, _ in samples) / n, sum(s for _, s in samples) / n
    slope = sum((r - mx) * (s - my) for r, s in samples) / sum((r - mx) ** 2 for r, _ in samples)
    return (2 if learnable else 1) * slope / row_bytes


def type_frame(graph: HeteroGraph, ratios: dict[str, float] | None = None) -> DataFrame:
    """(type, row_bytes, penalty, learnable); of schema size."""
    ratios = ratios or miss_penalty(graph.types)
    rows = [(t.name, t.row_bytes, float(ratios[t.name]), t.learnable) for t in graph.types.values()]
    kinds = {"type": pa.string(), "row_bytes": pa.int64(), "penalty": pa.float64(), "learnable": pa.bool_()}
    return graph.spark.createDataFrame(pa.table([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds.values())], names=list(kinds)))  # by Arrow: no Python task reads it


def visit_levels(visits: DataFrame) -> DataFrame:
    """(type, visits, n): how many nodes of a type have so many visits; a small table, kept."""
    return stored(visits.groupBy("type", "visits").agg(F.count(F.lit(1)).alias("n")), "levels")


def allocate_cache(visits: DataFrame, types: DataFrame, budget: int, hotness_only: bool = False) -> DataFrame:
    """(type, visits, share, bytes, rows): the budget in proportion to visits times penalty, or to visits alone; ``visits`` by node or by level."""
    each = F.col("visits") * F.col("n") if "n" in visits.columns else F.col("visits")
    totals = visits.groupBy("type").agg(F.sum(each).alias("visits")).join(F.broadcast(types), "type")
    score = F.col("visits").cast("double") if hotness_only else F.col("visits") * F.col("penalty")
    share = score / F.sum(score).over(Window.partitionBy(F.lit(0)))
    return totals.withColumn("share", share).select("type", "visits", "share", F.floor(F.col("share") * budget + 1e-9).cast("long").alias("bytes"), F.floor((F.col("share") * budget + 1e-9) / F.col("row_bytes")).cast("long").alias("rows"))


def fill_cache(visits: DataFrame, allocation: DataFrame, levels: DataFrame | None = None) -> DataFrame:
    """(type, id): the most visited nodes of each type while its rows last; ties by id.

    Counts by visit level (a small table) find the level at which the rows run out; only nodes of that level are ranked.  Levels, the nodes down to
    that level and the contents are kept, so that the visits are read once for each.
    """
    levels = visit_levels(visits) if levels is None else levels
    above = F.sum("n").over(Window.partitionBy("type").orderBy(F.desc("visits"))) - F.col("n")
    cuts = levels.select("type", "visits", "n", above.alias("above")).join(F.broadcast(allocation.select("type", "rows")), "type").where("above < rows")
    # at most a row for each row of the cache, as every level has a node
    placed = stored(visits.join(F.broadcast(cuts), ["type", "visits"]).select("type", "id", "above", "rows", (F.col("above") + F.col("n") <= F.col("rows")).alias("whole")), "placed")
    edge = dense_numbers(placed.where("not whole"), "type", "id", "rank").where("above + rank < rows").select("type", "id")
    return stored(placed.where("whole").select("type", "id").unionByName(edge), "held")


def fill_by_budget(visits: DataFrame, types: DataFrame, budget: int, hotness_only: bool = False) -> DataFrame:
    """Contents (type, id) of a cache whose budget is split by visits and penalty, or by visits alone."""
    levels = visit_levels(visits)
    return fill_cache(visits, allocate_cache(levels, types, budget, hotness_only), levels)


def cache_owner(node_id: Column, slots: int) -> Column:
    return F.pmod(node_id, F.lit(slots)).cast("int")


def fetch_features(store: DataFrame, cache: DataFrame, ids: DataFrame) -> DataFrame:
    """(id, h, hit): rows from the cache where it has them, from the store otherwise; the same rows as a plain join."""
    hot = ids.join(cache.select("id", "h"), "id").withColumn("hit", F.lit(True))
    cold = ids.join(cache.select("id"), "id", "left_anti").join(store.select("id", "h"), "id").withColumn("hit", F.lit(False))
    return hot.unionByName(cold)


def hit_rate(visits: DataFrame, cache: DataFrame) -> DataFrame:
    """(type, visits, hits, rate) of a trace of visits against fixed contents."""
    seen = visits.join(cache.withColumn("held", F.lit(True)), ["type", "id"], "left")
    out = seen.groupBy("type").agg(F.sum("visits").alias("visits"), F.coalesce(F.sum(F.when(F.col("held"), F.col("visits"))), F.lit(0)).alias("hits"))
    return out.withColumn("rate", F.round(F.col("hits") / F.col("visits"), 6))


def miss_cost(visits: DataFrame, cache: DataFrame, types: DataFrame) -> DataFrame:
    """(type, cost): misses times the penalty of a row, what the allocation tries to lower."""
    missed = visits.join(cache, ["type", "id"], "left_anti").join(F.broadcast(types), "type")
    return missed.groupBy("type").agg(F.round(F.sum(F.col("visits") * F.col("penalty") * F.col("row_bytes")), 6).alias("cost"))


def hit_split(reads: DataFrame, cache: DataFrame, slots: int) -> DataFrame:
    """(type, local, peer, miss) visits of reads (type, id, slot, visits) when slot ``id mod slots`` owns a cached row."""
    held = reads.join(cache.withColumn("held", F.lit(True)), ["type", "id"], "left")
    kind = F.when(F.col("held").isNull(), "miss").when(cache_owner(F.col("id"), slots) == F.col("slot"), "local").otherwise("peer")
    total = lambda k: F.coalesce(F.sum(F.when(kind == k, F.col("visits"))), F.lit(0)).alias(k)
    return held.groupBy("type").agg(total("local"), total("peer"), total("miss"))


def replica_sync_bytes(visits: DataFrame, cache: DataFrame, types: DataFrame, slots: int) -> DataFrame:
    """(type, bytes) that keeping a copy of each learnable row in every slot would send: each update to all other slots."""
    held = visits.join(cache, ["type", "id"], "left_semi").join(F.broadcast(types.where("learnable")), "type")
    return held.groupBy("type").agg((F.sum(F.col("visits") * F.col("row_bytes")) * (slots - 1)).alias("bytes"))


def simulate_lru(trace: DataFrame, capacity: int) -> DataFrame:
    """(part, reads, hits) of a cache that replaces the least recently used row; trace: (part, step, type, id).

    Replays each part in order; a part's trace streams through one task, and only ``capacity`` keys are held.
    """
    ordered = trace.repartition("part").sortWithinPartitions("part", "step", "type", "id").select("part", "type", "id")

    def replay(frames: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, held, reads, hits = None, OrderedDict(), 0, 0
        rows = []
        for batch in frames:
            for p, t, i in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                if p != part:
                    if part is not None:
                        rows.append((part, reads, hits))
                    part, held, reads, hits = p, OrderedDict(), 0, 0
                reads += 1
                if (t, i) in held:
                    hits += 1
                    held.move_to_end((t, i))
                else:
                    held[t, i] = True
                    if len(held) > capacity:
                        held.popitem(last=False)
        if part is not None:
            rows.append((part, reads, hits))
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.int32() if k == 0 else pa.int64()) for k in range(3)], ["part", "reads", "hits"])

    return ordered.mapInArrow(replay, "part int, reads long, hits long")
