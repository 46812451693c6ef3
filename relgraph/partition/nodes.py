"""Node partitioners of the fetch-first baselines: random, typewise random, multilevel min-cut and min-volume, halos and relabelling.

A partition is (type, id, part); unlike the schema-tree plan it has a row per node.
"""

from __future__ import annotations

from collections.abc import Iterable
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..graph import HeteroGraph, dense_numbers, homogenize


def hash_int(*parts: Column) -> Column:
    """First 32 bits of md5 over the parts, joined by bars: equal in Spark, DuckDB and Python."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *[p.cast("string") for p in parts]).cast("binary")), 1, 8), 16, 10).cast("long")


def random_nodes(graph: HeteroGraph, p: int, seed: int = 0) -> DataFrame:
    """Every node at random, whatever its type."""
    return graph.long_nodes().withColumn("part", F.pmod(hash_int(F.lit(seed), F.col("type"), F.col("id")), F.lit(p)).cast("int"))


def typewise_random(graph: HeteroGraph, p: int, seed: int = 0) -> DataFrame:
    """Each type dealt out evenly by itself, in hash order; for graphs whose types all have features."""
    bare = sorted(t.name for t in graph.types.values() if t.learnable)
    if bare:
        raise ValueError(f"typewise random partitioning does not support featureless types: {bare}")
    ranked = dense_numbers(graph.long_nodes().withColumn("_h", hash_int(F.lit(seed), F.col("type"), F.col("id")) * 1_000_003 + F.col("id")), "type", "_h", "rank")
    return ranked.select("type", "id", F.pmod("rank", F.lit(p)).cast("int").alias("part"))


def both_ways(edges: DataFrame) -> DataFrame:
    """(u, v, w): undirected weights between distinct ends."""
    flat = edges.select(F.col("gsrc").alias("u"), F.col("gdst").alias("v")).where("u <> v")
    return flat.unionByName(flat.select(F.col("v").alias("u"), F.col("u").alias("v"))).groupBy("u", "v").agg(F.count(F.lit(1)).alias("w"))


def _coarsen(links: DataFrame, sizes: DataFrame, loose: bool = False) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Merges pairs that are each other's heaviest neighbour, then pairs of the others that have one heaviest neighbour (``loose``: any
    two of the others): (map u -> c, coarse links, coarse sizes).  Groups of the second step are dealt into buckets of about 64."""
    choice = links.groupBy("u").agg(F.max_by("v", F.struct("w", F.pmod(F.xxhash64("v", "u"), F.lit(1 << 30)), -F.col("v"))).alias("v"))
    other = choice.select(F.col("u").alias("v"), F.col("v").alias("back"))
    pairs = choice.join(other, "v").where((F.col("back") == F.col("u")) & (F.col("u") < F.col("v"))).select("u", "v").checkpoint(eager=True)
    single = sizes.select("u").join(pairs.select(F.explode(F.array("u", "v")).alias("u")), "u", "left_anti")
    single = single.select("u", F.lit(None).cast("long").alias("hub")) if loose else single.join(choice, "u", "left").select("u", F.col("v").alias("hub"))
    single = single.select("u", F.coalesce("hub", F.lit(-1)).alias("hub"))
    crowd = single.groupBy("hub").agg(F.ceil(F.count(F.lit(1)) / 64).alias("buckets"))
    dealt = single.join(crowd, "hub").withColumn("bucket", F.pmod(F.xxhash64("u"), F.col("buckets")))
    dealt = dealt.withColumn("k", F.floor((F.row_number().over(Window.partitionBy("hub", "bucket").orderBy("u")) - 1) / 2))
    siblings = dealt.select("u", F.min("u").over(Window.partitionBy("hub", "bucket", "k")).alias("c"))
    to = siblings.unionByName(pairs.select(F.col("u").alias("c"), F.explode(F.array("u", "v")).alias("u"))).checkpoint(eager=True)
    merged = sizes.join(to, "u")
    coarse = links.join(to.withColumnRenamed("c", "a"), "u").join(to.select(F.col("u").alias("v"), F.col("c").alias("b")), "v").where("a <> b").groupBy(F.col("a").alias("u"), F.col("b").alias("v")).agg(F.sum("w").alias("w"))
    return to, coarse, merged.groupBy(F.col("c").alias("u")).agg(F.sum("size").alias("size"))


def _grow(links: Iterable, sizes: dict[int, int], p: int) -> dict[int, int]:
    """Greedy growth on the driver over a coarse graph of bounded size."""
    near: dict[int, list] = {}
    for u, v, w in links:
        near.setdefault(u, []).append((v, w))
    goal, out, left = sum(sizes.values()) / p, {}, set(sizes)
    for part in range(p - 1):
        load, pull = 0, {}
        while left and load < goal:
            u = max(pull, key=lambda x: (pull[x], -x)) if pull else min(left)
            pull.pop(u, None)
            if load and load + sizes[u] > 1.1 * goal:
                if pull:
                    continue
                break
            out[u] = part
            left.discard(u)
            load += sizes[u]
            for v, w in near.get(u, ()):
                if v in left:
                    pull[v] = pull.get(v, 0) + w
    return out | dict.fromkeys(left, p - 1)


def _refine(links: DataFrame, part: DataFrame, p: int, rounds: int, by: str) -> DataFrame:
    """Swaps equally many nodes between each two parts, best gain first, while the objective falls."""

    def value(frame: DataFrame) -> int:
        far = links.join(frame.select("u", F.col("part").alias("pu")), "u").join(frame.select(F.col("u").alias("v"), F.col("part").alias("pv")), "v").where("pu <> pv")
        return (far.agg(F.sum("w")) if by == "cut" else far.agg(F.count_distinct("u", "pv"))).first()[0] or 0

    part = part.checkpoint(eager=True)
    best = value(part)
    for i in range(rounds):
        pull = links.join(part.select(F.col("u").alias("v"), "part"), "v").groupBy("u", "part").agg((F.sum("w") if by == "cut" else F.min(F.lit(1))).alias("w"))
        own = part.select("u", F.col("part").alias("own"))
        scored = pull.join(own, "u")
        home = scored.where("part = own").select("u", F.col("w").alias("stay"))
        best_away = scored.where("part <> own").groupBy("u", "own").agg(F.max_by("part", F.struct("w", -F.col("part"))).alias("to"), F.max("w").alias("go"))
        gains = best_away.join(home, "u", "left").withColumn("gain", F.col("go") - F.coalesce("stay", F.lit(0))).where("gain > 0")
        gains = gains.where(F.pmod(F.xxhash64("u", F.lit(i)), F.lit(2)) == 0)  # half at a time, so that neighbours do not just trade places
        level = gains.groupBy("own", "to", "gain").agg(F.count(F.lit(1)).alias("n"))
        above = Window.rowsBetween(Window.unboundedPreceding, -1)
        bands = level.groupBy("own", "to", F.floor(F.col("gain") / 1024).alias("band")).agg(F.sum("n").alias("total"))
        room = bands.groupBy("own", "to").agg(F.sum("total").alias("all"))
        back = room.select(F.col("own").alias("to"), F.col("to").alias("own"), F.col("all").alias("other"))
        room = room.join(back, ["own", "to"]).select("own", "to", F.least("all", "other").alias("room"))
        bands = bands.withColumn("higher", F.coalesce(F.sum("total").over(above.partitionBy("own", "to").orderBy(F.desc("band"))), F.lit(0)))
        level = level.withColumn("band", F.floor(F.col("gain") / 1024)).join(bands, ["own", "to", "band"])
        level = level.withColumn("before", F.col("higher") + F.coalesce(F.sum("n").over(above.partitionBy("own", "to", "band").orderBy(F.desc("gain"))), F.lit(0)))
        take = level.join(F.broadcast(room), ["own", "to"]).where("room > before").select("own", "to", "gain", F.least(F.lit(1.0), (F.col("room") - F.col("before")) / F.col("n")).alias("share"))
        moves = gains.join(take, ["own", "to", "gain"]).where(F.pmod(F.xxhash64(F.col("u"), F.lit(i), F.lit("m")), F.lit(1_000_000)) < F.col("share") * 1_000_000).select("u", F.col("to").alias("new"))
        trial = part.join(moves, "u", "left").select("u", F.coalesce("new", "part").cast("int").alias("part")).checkpoint(eager=True)
        now = value(trial)
        if now >= best:
            break
        part, best = trial, now
    return part


def multilevel(graph: HeteroGraph, p: int, by: str = "cut", rounds: int = 4, small: int = 10_000) -> DataFrame:
    """Coarsen by mutual heaviest edges and pairs with one heaviest neighbour until ``small`` vertices are left, grow parts greedily on the coarsest graph (driver only below ``small`` vertices), project and refine.

    ``by``: ``cut`` counts edges between parts, ``volume`` counts for each node the other parts its neighbours are in.
    Needs a checkpoint directory.
    """
    spark = graph.spark
    nodes, edges = homogenize(graph)
    nodes = nodes.checkpoint(eager=True)
    links = both_ways(edges).checkpoint(eager=True)
    sizes = nodes.select(F.col("gid").alias("u"), F.lit(1).cast("long").alias("size"))
    stack, n = [], sizes.count()
    loose = False
    while n > small:
        to, coarse, coarse_sizes = _coarsen(links, sizes, loose)
        coarse, coarse_sizes = coarse.checkpoint(eager=True), coarse_sizes.checkpoint(eager=True)
        m = coarse_sizes.count()
        stack.append((to, links, sizes))
        links, sizes, loose, n = coarse, coarse_sizes, m > 0.9 * n, m
    ends, loads = links.select("u", "v", "w").toArrow(), sizes.select("u", "size").toArrow()
    part = _grow(zip(*(c.to_pylist() for c in ends.columns), strict=True), dict(zip(*(c.to_pylist() for c in loads.columns), strict=True)), p)
    part = spark.createDataFrame(list(part.items()), "u long, part int")
    for to, fine, _ in reversed(stack):
        part = to.join(part.withColumnRenamed("u", "c"), "c").select("u", "part")
        part = _refine(fine, part, p, rounds, by)
    if not stack:
        part = _refine(links, part, p, rounds, by)
    return nodes.join(part.withColumnRenamed("u", "gid"), "gid").select("type", "id", "part")


def mincut_nodes(graph: HeteroGraph, p: int, rounds: int = 4) -> DataFrame:
    return multilevel(graph, p, "cut", rounds)


def minvol_nodes(graph: HeteroGraph, p: int, rounds: int = 4) -> DataFrame:
    return multilevel(graph, p, "volume", rounds)


def tagged_edges(graph: HeteroGraph, part: DataFrame) -> DataFrame:
    """Edges with the parts of both ends."""
    src = part.select(F.col("type").alias("src_type"), F.col("id").alias("src"), F.col("part").alias("src_part"))
    dst = part.select(F.col("type").alias("dst_type"), F.col("id").alias("dst"), F.col("part").alias("dst_part"))
    return graph.long_edges().join(src, ["src_type", "src"]).join(dst, ["dst_type", "dst"])


def with_halo(graph: HeteroGraph, part: DataFrame) -> DataFrame:
    """(part, relation, src, dst): an edge lives with its destination and, when the source is elsewhere, there too (1-hop halo)."""
    e = tagged_edges(graph, part)
    return e.select(F.explode(F.array_distinct(F.array("dst_part", "src_part"))).alias("part"), "relation", "src", "dst")


def relabel_contiguous(part: DataFrame) -> DataFrame:
    """(part, type, id, new_id): ids of a part in one range, parts one after another, in order of type and id."""
    types = sorted(r[0] for r in part.select("type").distinct().collect())
    code = reduce(lambda acc, kv: F.when(F.col("type") == kv[1], kv[0]).otherwise(acc), list(enumerate(types)), F.lit(0))
    span = (part.agg(F.max("id")).first()[0] or 0) + 1
    ranked = dense_numbers(part.withColumn("_key", code.cast("long") * F.lit(span) + F.col("id")), "part", "_key", "rank")
    counts = part.groupBy("part").agg(F.count(F.lit(1)).alias("n"))
    base = F.broadcast(counts.select("part", (F.sum("n").over(Window.partitionBy(F.lit(0)).orderBy("part")) - F.col("n")).alias("base")))
    return ranked.join(base, "part").select("part", "type", "id", (F.col("base") + F.col("rank")).alias("new_id"))


def feature_split(graph: HeteroGraph, p: int) -> DataFrame:
    """(part, type, id, feat): each worker holds a range of dimensions of every node; for graphs whose types have one width."""
    widths = {t.dim for t in graph.types.values()}
    if len(widths) > 1:
        raise ValueError(f"a split by feature dimension needs one width, not {sorted(widths)}")
    d = widths.pop()
    if d % p:
        raise ValueError(f"{d} dimensions do not split evenly over {p} workers")
    step = d // p
    parts = [graph.initial(t).select(F.lit(t).alias("type"), "id", F.posexplode(F.array(*[F.slice("h", 1 + i * step, step) for i in range(p)])).alias("part", "feat")) for t in sorted(graph.types)]
    return reduce(DataFrame.unionByName, parts)
