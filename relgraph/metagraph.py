"""Metagraph (counts by type and relation), metatree, sub-metatrees and their weights.

These are tables of schema size.  The metatree is unrolled by a recursive query; the driver-side form of the same rows is what the planner works on.
"""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .graph import HeteroGraph

WEIGHTS = ("distinct_all", "multiset_leaf", "distinct_leaf", "multiset_all")


@dataclass(frozen=True)
class MetaGraph:
    """Counts; ``links``: relation name -> (source type, destination type, edges)."""

    nodes: dict[str, int]
    links: dict[str, tuple[str, str, int]]

    def into(self, type_name: str) -> list[str]:
        return sorted(n for n, (_, d, _) in self.links.items() if d == type_name)

    def with_super_root(self, targets: Sequence[str], name: str = "*") -> MetaGraph:
        """A virtual type linked from every target, without nodes or edges of its own."""
        return MetaGraph(self.nodes | {name: 0}, self.links | {f"{t}>{name}": (t, name, 0) for t in targets})


def link_counts(graph: HeteroGraph) -> DataFrame:
    """(relation, src_type, dst_type, n_edges)."""
    return graph.long_edges().groupBy("relation", "src_type", "dst_type").agg(F.count(F.lit(1)).alias("n_edges"))


def type_counts(graph: HeteroGraph) -> DataFrame:
    return graph.long_nodes().groupBy("type").agg(F.count(F.lit(1)).alias("n_nodes"))


def metagraph_frame(graph: HeteroGraph) -> DataFrame:
    """(relation, src_type, dst_type, n_edges, n_src, n_dst)."""
    n = type_counts(graph)
    return (
        link_counts(graph)
        .join(F.broadcast(n.select(F.col("type").alias("src_type"), F.col("n_nodes").alias("n_src"))), "src_type")
        .join(F.broadcast(n.select(F.col("type").alias("dst_type"), F.col("n_nodes").alias("n_dst"))), "dst_type")
    )


def measure(graph: HeteroGraph) -> MetaGraph:
    """Brings the counts, and nothing else, to the driver."""
    return MetaGraph({r["type"]: r["n_nodes"] for r in type_counts(graph).collect()}, {r["relation"]: (r["src_type"], r["dst_type"], r["n_edges"]) for r in link_counts(graph).collect()})


@dataclass(frozen=True)
class Step:
    """A link of the metatree: ``path`` holds the relations from the root to it."""

    path: tuple[str, ...]
    src_type: str

    @property
    def depth(self) -> int:
        return len(self.path)

    @property
    def tree(self) -> str:
        return self.path[0]

    @property
    def relation(self) -> str:
        return self.path[-1]


def build_metatree(meta: MetaGraph, target: str, k: int = 2, metapaths: Iterable[Sequence[str]] | None = None) -> list[Step]:
    """Unrolls the metagraph from the target over incoming relations, or along given metapaths (relations from the root outwards)."""
    if metapaths is not None:
        steps = {tuple(p[: i + 1]) for p in metapaths for i in range(len(p))}
        for path in steps:
            at = target
            for name in path:
                src, dst, _ = meta.links[name]
                if dst != at:
                    raise ValueError(f"{name} does not lead into {at}")
                at = src
        return [Step(p, meta.links[p[-1]][0]) for p in sorted(steps)]
    out, frontier = [], [Step((n,), meta.links[n][0]) for n in meta.into(target)]
    for depth in range(1, k + 1):
        out += frontier
        if depth < k:
            frontier = [Step((*s.path, n), meta.links[n][0]) for s in frontier for n in meta.into(s.src_type)]
    return out


def metatree_frame(graph: HeteroGraph, target: str, k: int) -> DataFrame:
    """The same by a recursive query over the metagraph: (tree_id, path, depth, relation, src_type).

    Links are the relations that have edges.  They are counted once; the recursion reads the counted rows, of schema size.
    """
    spark = graph.spark
    links = [(r["relation"], r["src_type"], r["dst_type"]) for r in link_counts(graph).collect()]
    spark.createDataFrame(links, "relation string, src_type string, dst_type string").createOrReplaceTempView("relgraph_links")
    return spark.sql(
        """
        WITH RECURSIVE tree(tree_id, path, depth, relation, src_type) AS (
          SELECT relation, relation, 1, relation, src_type FROM relgraph_links WHERE dst_type = :target
          UNION ALL
          SELECT t.tree_id, concat(t.path, '/', l.relation), t.depth + 1, l.relation, l.src_type
          FROM tree t JOIN relgraph_links l ON l.dst_type = t.src_type WHERE t.depth < :k
        ) SELECT * FROM tree
        """,
        args={"target": target, "k": k},
    )


def split_metatree(tree: Iterable[Step]) -> dict[str, list[Step]]:
    """Sub-metatrees by the root's child link."""
    out: dict[str, list[Step]] = {}
    for s in tree:
        out.setdefault(s.tree, []).append(s)
    return dict(sorted(out.items()))


def weigh(meta: MetaGraph, sub: Sequence[Step], target: str, mode: str = "distinct_all") -> int:
    """Edges of the links plus nodes of the vertices; over all of the sub-metatree or its outermost hop, each once or as often as it is there."""
    if mode not in WEIGHTS:
        raise ValueError(f"mode is one of {WEIGHTS}")
    inner = {s.path[:-1] for s in sub}
    steps = [s for s in sub if s.path not in inner] if mode.endswith("leaf") else list(sub)
    links, vertices = [s.relation for s in steps], [s.src_type for s in steps]
    if mode == "distinct_all":
        vertices.append(target)
    if mode.startswith("distinct"):
        links, vertices = sorted(set(links)), sorted(set(vertices))
    return sum(meta.links[r][2] for r in links) + sum(meta.nodes[v] for v in vertices)
