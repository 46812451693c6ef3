"""Schema-tree partitioning: unroll the schema from the target, split at the root, weigh, assign heaviest first, drop repeats.

Planning works on counts by type and relation only, so it does not depend on the number of nodes or edges.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterable, Sequence
from dataclasses import dataclass
from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import HeteroGraph
from ..metagraph import MetaGraph, build_metatree, measure, split_metatree, weigh


def lpt_assign(weights: dict[str, int], p: int) -> dict[str, int]:
    """Heaviest first onto the least loaded part; ties by name, then by the lowest part."""
    loads = [(0, i) for i in range(p)]
    heapq.heapify(loads)
    out = {}
    for name in sorted(weights, key=lambda n: (-weights[n], n)):
        load, part = heapq.heappop(loads)
        out[name] = part
        heapq.heappush(loads, (load + weights[name], part))
    return out


def exact_assign(weights: dict[str, int], p: int, most: int = 12) -> dict[str, int]:
    """The least possible largest load by enumeration, for few items."""
    names = sorted(weights)
    if len(names) > most:
        raise ValueError(f"enumeration is for at most {most} items")
    best = min(product(range(p), repeat=len(names)), key=lambda a: max(sum(weights[n] for n, part in zip(names, a, strict=True) if part == i) for i in range(p)))
    return dict(zip(names, best, strict=True))


def max_load(weights: dict[str, int], assignment: dict[str, int], p: int) -> int:
    return max(sum(w for n, w in weights.items() if assignment[n] == i) for i in range(p))


@dataclass(frozen=True)
class HybridSlot:
    """A part of the hybrid plan: sub-metatrees it holds and the share of target nodes it serves."""

    part: int
    trees: tuple[str, ...]
    dp_rank: int
    dp_size: int


def hybrid_plan(weights: dict[str, int], p: int) -> list[HybridSlot]:
    """Fewer sub-metatrees than parts: each gets a group of parts by weight (largest remainders, at least one), which split the targets."""
    names = sorted(weights)
    if len(names) >= p:
        by_part: dict[int, list[str]] = {i: [] for i in range(p)}
        for n, i in lpt_assign(weights, p).items():
            by_part[i].append(n)
        return [HybridSlot(i, tuple(sorted(t)), 0, 1) for i, t in by_part.items()]
    total, spare = sum(weights.values()), p - len(names)
    shares = {n: weights[n] * spare / total for n in names}
    sizes = {n: 1 + int(shares[n]) for n in names}
    for n in sorted(names, key=lambda n: (int(shares[n]) - shares[n], n))[: p - sum(sizes.values())]:
        sizes[n] += 1
    out = []
    for n in names:
        out += [HybridSlot(len(out) + r, (n,), r, sizes[n]) for r in range(sizes[n])]
    return out


@dataclass(frozen=True)
class Plan:
    """Which relations each part holds, and which sub-metatrees they serve."""

    graph_name: str
    targets: tuple[str, ...]
    p: int
    k: int
    meta: MetaGraph
    weights: dict[str, int]
    trees: dict[str, int]
    relations: dict[int, tuple[str, ...]]
    subtrees: dict[str, tuple[tuple[str, ...], ...]]

    @property
    def loads(self) -> list[int]:
        return [sum(w for n, w in self.weights.items() if self.trees[n] == i) for i in range(self.p)]

    @property
    def shared(self) -> dict[str, list[int]]:
        """Relations that several parts hold; their parameters need synchronising."""
        owners: dict[str, list[int]] = {}
        for part, names in self.relations.items():
            for n in names:
                owners.setdefault(n, []).append(part)
        return {n: ps for n, ps in sorted(owners.items()) if len(ps) > 1}

    def stats(self) -> list[tuple[int, int, int, int]]:
        """(part, unique relations, nodes, edges)."""
        out = []
        for part in range(self.p):
            names = self.relations.get(part, ())
            types = {t for n in names for t in self.meta.links[n][:2]}
            out.append((part, len(names), sum(self.meta.nodes[t] for t in types), sum(self.meta.links[n][2] for n in names)))
        return out


def plan(meta: MetaGraph, targets: str | Sequence[str], p: int, k: int = 2, metapaths: Iterable[Sequence[str]] | None = None, mode: str = "distinct_all", multi: str = "forest", name: str = "") -> Plan:
    """All four steps.  Several targets: a metatree each (``forest``), or one under a virtual ``super_root``."""
    targets = (targets,) if isinstance(targets, str) else tuple(targets)
    if multi == "super_root" and len(targets) > 1:
        wide = meta.with_super_root(targets)
        tree = build_metatree(wide, "*", k + 1)
        subs = {s: [x for x in steps if x.depth > 1] for s, steps in split_metatree(tree).items()}
        weights = {s: weigh(wide, [*steps], wide.links[s][0]) for s, steps in subs.items()}
        paths = {s: tuple(x.path[1:] for x in steps) for s, steps in subs.items()}
        meta_used = meta
    else:
        weights, paths = {}, {}
        for target in targets:
            for tree_id, steps in split_metatree(build_metatree(meta, target, k, metapaths)).items():
                key = tree_id if len(targets) == 1 else f"{target}|{tree_id}"
                weights[key] = weigh(meta, steps, target, mode)
                paths[key] = tuple(s.path for s in steps)
        meta_used = meta
    trees = lpt_assign(weights, p)
    relations = {i: tuple(sorted({path[-1] for t, part in trees.items() if part == i for path in paths[t]})) for i in range(p)}
    return Plan(name, targets, p, k, meta_used, weights, trees, relations, paths)


def partition(graph: HeteroGraph, p: int, k: int = 2, metapaths: Iterable[Sequence[str]] | None = None, targets: Sequence[str] | None = None, mode: str = "distinct_all", multi: str = "forest") -> Plan:
    """The public call: measures the graph's schema and plans."""
    return plan(measure(graph), targets or graph.target, p, k, metapaths, mode, multi, graph.name)


def assignment_frame(graph: HeteroGraph, plan_: Plan) -> DataFrame:
    """(part_id, relation); of schema size."""
    return graph.spark.createDataFrame([(part, n) for part, names in plan_.relations.items() for n in names], "part_id int, relation string")


def materialize(graph: HeteroGraph, plan_: Plan, path: str, physical: bool = False) -> DataFrame:
    """Writes each relation slice once under ``relation=``, clustered by destination, and returns (part_id, relation, path).

    A slice that several parts hold is referred to by each; ``physical`` copies it under ``part_id=`` instead.
    """
    edges = graph.long_edges()
    if physical:
        edges = edges.join(F.broadcast(assignment_frame(graph, plan_)), "relation")
        edges.repartition("part_id", "relation", F.pmod(F.xxhash64("dst"), F.lit(64))).sortWithinPartitions("part_id", "relation", "dst").write.partitionBy("part_id", "relation").mode("overwrite").parquet(path)
        return assignment_frame(graph, plan_).select("part_id", "relation", F.concat(F.lit(f"{path}/part_id="), "part_id", F.lit("/relation="), "relation").alias("path"))
    edges.repartition("relation", F.pmod(F.xxhash64("dst"), F.lit(64))).sortWithinPartitions("relation", "dst").write.partitionBy("relation").mode("overwrite").parquet(path)
    return assignment_frame(graph, plan_).select("part_id", "relation", F.concat(F.lit(f"{path}/relation="), "relation").alias("path"))


def relation_partition(meta: MetaGraph, p: int, by: str = "lpt", seed: int = 0) -> dict[str, int]:
    """The plain relation partition of the ablation: single relations by edge count, or at random, without regard to dependencies."""
    if by == "lpt":
        return lpt_assign({n: link[2] for n, link in meta.links.items()}, p)
    import hashlib

    return {n: int(hashlib.md5(f"{seed}|{n}".encode()).hexdigest()[:8], 16) % p for n in sorted(meta.links)}
