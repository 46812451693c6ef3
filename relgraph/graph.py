"""Typed graphs over DataFrames: node types, relations, and their slices.

A graph never becomes one mixed table: every node type and every relation is its own lazy DataFrame, so a query opens only the
slices it needs.  Edges are (src, dst) of 64-bit ids; a reversed relation swaps the columns and copies nothing.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions.vectors import hashed_vector


@dataclass(frozen=True, order=True)
class Relation:
    """Source type, destination type and, where several relations join the same types, a kind."""

    src: str
    dst: str
    kind: str = ""
    reversed: bool = False

    @property
    def name(self) -> str:
        return f"{self.src}>{self.dst}{':' + self.kind if self.kind else ''}"

    def reverse(self) -> Relation:
        return Relation(self.dst, self.src, self.kind, not self.reversed)


@dataclass(frozen=True)
class NodeType:
    """A type with static features of ``dim`` numbers, or, where ``learnable``, rows that training updates."""

    name: str
    dim: int
    learnable: bool = False
    elem_bytes: int = 4

    @property
    def row_bytes(self) -> int:
        """Bytes of one row in a cache: the feature, and for a learnable row both optimizer moments."""
        return self.dim * self.elem_bytes * (3 if self.learnable else 1)


@dataclass(frozen=True)
class RelationSlice:
    """All edges of one relation and all nodes of its two types."""

    relation: Relation
    edges: DataFrame
    src_nodes: DataFrame
    dst_nodes: DataFrame


@dataclass(frozen=True)
class HeteroGraph:
    """``nodes``: (id, feat) by type; ``edges``: (src, dst) by relation; ``labels``: (id, label) of the target.

    ``repeated``: the rows that a relation's edges are the distinct ones of, for readers that drop repeats themselves.  ``scans``: a table and its two
    columns (source, destination) with the same rows; relations that name one table can be read from it at once.
    """

    spark: SparkSession
    types: dict[str, NodeType]
    nodes: dict[str, DataFrame]
    edges: dict[Relation, DataFrame]
    target: str
    labels: DataFrame | None = None
    name: str = ""
    notes: dict = field(default_factory=dict)
    repeated: dict[Relation, DataFrame] = field(default_factory=dict)
    scans: dict[Relation, tuple[DataFrame, str, str]] = field(default_factory=dict)

    def __post_init__(self):
        for r in self.edges:
            missing = {r.src, r.dst} - set(self.types)
            if missing:
                raise ValueError(f"relation {r.name} names unknown types {sorted(missing)}")
        if self.target not in self.types:
            raise ValueError(f"target {self.target!r} is no node type")

    @property
    def relations(self) -> list[Relation]:
        return sorted(self.edges, key=lambda r: r.name)

    def relation(self, name: str) -> Relation:
        return next(r for r in self.edges if r.name == name)

    def with_reverses(self, skip: Iterable[str] = ()) -> HeteroGraph:
        """Adds the reverse of every relation that is not in ``skip`` and does not join a type to itself."""
        def more(edges):
            return {r.reverse(): e.select(F.col("dst").alias("src"), F.col("src").alias("dst")) for r, e in edges.items() if r.src != r.dst and r.name not in skip}

        scans = {r.reverse(): (table, dst, src) for r, (table, src, dst) in self.scans.items() if r.src != r.dst and r.name not in skip}
        return replace(self, edges=self.edges | more(self.edges), repeated=self.repeated | more(self.repeated), scans=self.scans | scans)

    def slice(self, relation: Relation | str) -> RelationSlice:
        r = self.relation(relation) if isinstance(relation, str) else relation
        return RelationSlice(r, self.edges[r], self.nodes[r.src], self.nodes[r.dst])

    def only(self, relations: Iterable[Relation]) -> HeteroGraph:
        keep = set(relations)
        return replace(self, edges={r: e for r, e in self.edges.items() if r in keep}, repeated={r: e for r, e in self.repeated.items() if r in keep}, scans={r: e for r, e in self.scans.items() if r in keep})

    def long_edges(self) -> DataFrame:
        """(relation, src_type, dst_type, src, dst) of all relations."""
        parts = [e.select(F.lit(r.name).alias("relation"), F.lit(r.src).alias("src_type"), F.lit(r.dst).alias("dst_type"), "src", "dst") for r, e in sorted(self.edges.items(), key=lambda x: x[0].name)]
        return reduce(DataFrame.unionByName, parts)

    def long_nodes(self) -> DataFrame:
        parts = [n.select(F.lit(t).alias("type"), "id") for t, n in sorted(self.nodes.items())]
        return reduce(DataFrame.unionByName, parts)

    def initial(self, type_name: str) -> DataFrame:
        """(id, h): the static feature, or for a learnable type the deterministic start of its rows."""
        t = self.types[type_name]
        if t.learnable:
            return self.nodes[type_name].select("id", hashed_vector(type_name, F.col("id"), t.dim).alias("h"))
        return self.nodes[type_name].select("id", F.col("feat").alias("h"))


def metapath_pairs(graph: HeteroGraph, path: list[str], with_counts: bool = False) -> DataFrame:
    """Ends of a metapath (src, dst) with how many instances join them; ``path`` names relations from the far end to the target.

    Intermediate pairs are counted before the next join, so a hub multiplies counts and not rows.
    """
    first, *rest = [graph.edges[graph.relation(p)] for p in path]
    pairs = first.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n"))
    for step in rest:
        step = step.select(F.col("src").alias("dst"), F.col("dst").alias("far"))
        pairs = pairs.join(step, "dst").groupBy("src", F.col("far").alias("dst")).agg(F.sum("n").alias("n"))
    return pairs if with_counts else pairs.select("src", "dst")


def dense_numbers(frame: DataFrame, group: str, key: str, out: str, buckets: int = 1024) -> DataFrame:
    """Adds 0, 1, 2... in order of ``key`` within ``group``, without sorting a group in one task.

    Ids fall into value buckets; a table of bucket counts (groups x buckets rows) is summed up and broadcast, and ranks are taken
    inside a bucket.
    """
    low, high = frame.agg(F.min(key), F.max(key)).first()
    if low is None:
        return frame.withColumn(out, F.lit(None).cast("long"))
    step = max(1, -(-(high - low + 1) // buckets))
    placed = frame.withColumn("_bucket", F.floor((F.col(key) - F.lit(low)) / F.lit(step)).cast("int"))
    counts = placed.groupBy(group, "_bucket").agg(F.count(F.lit(1)).alias("_n"))
    before = counts.select(group, "_bucket", (F.sum("_n").over(Window.partitionBy(group).orderBy("_bucket")) - F.col("_n")).alias("_before"))
    ranked = placed.withColumn("_rank", F.row_number().over(Window.partitionBy(group, "_bucket").orderBy(key)))
    return ranked.join(F.broadcast(before), [group, "_bucket"]).withColumn(out, (F.col("_before") + F.col("_rank") - 1).cast("long")).drop("_bucket", "_rank", "_before")


def homogenize(graph: HeteroGraph) -> tuple[DataFrame, DataFrame]:
    """One node table (gid, type, id) and one edge table (relation, gsrc, gdst) with global ids: what type-blind systems store.

    Global ids are the rank within a type plus the number of nodes of earlier types; only the counts come to the driver.
    """
    counts = {r["type"]: r["n"] for r in graph.long_nodes().groupBy("type").agg(F.count(F.lit(1)).alias("n")).collect()}
    offsets, base = [], 0
    for t in sorted(counts):
        offsets.append((t, base))
        base += counts[t]
    base_of = F.broadcast(graph.spark.createDataFrame(offsets, "type string, base long"))
    nodes = dense_numbers(graph.long_nodes(), "type", "id", "rank").join(base_of, "type").select("type", "id", (F.col("base") + F.col("rank")).alias("gid"))
    edges = graph.long_edges()
    left = nodes.select(F.col("type").alias("src_type"), F.col("id").alias("src"), F.col("gid").alias("gsrc"))
    right = nodes.select(F.col("type").alias("dst_type"), F.col("id").alias("dst"), F.col("gid").alias("gdst"))
    return nodes, edges.join(left, ["src_type", "src"]).join(right, ["dst_type", "dst"]).select("relation", "gsrc", "gdst")
