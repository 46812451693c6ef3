"""Relation-specific and cross-relation aggregation, and the forward pass of the models.

Relation aggregates are per-dimension sums, means and maxima, which Spark combines before the shuffle; attention merges through (max, sum of
exponentials, weighted sum).  The destination's side of attention reads its input features at every layer, so that parts of a relation-first
execution need no embedding of each other.  ``planner`` picks the cheaper order of a linear map and a linear aggregate.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions.vectors import dim_of, leaky, matmul, relu, vector_max, vector_mean, vector_sum, weight, weight_matrix, zeros
from .graph import HeteroGraph, Relation
from .plans.planner import linear_order

AGGREGATES: dict[str, Callable] = {"mean": vector_mean, "sum": vector_sum, "max": vector_max}


def agg_relation(edges: DataFrame, h: DataFrame, dim: int, kind: str = "mean", keys: tuple[str, ...] = ()) -> DataFrame:
    """(keys..., dst, h) from edges (keys..., src, dst) and sources' (id, h).  ``gcn_norm`` divides by the root of both degrees."""
    source = h.select(F.col("id").alias("src"), "h")
    if kind == "gcn_norm":
        out_degree = edges.groupBy("src").agg(F.count(F.lit(1)).alias("du"))
        in_degree = edges.groupBy("dst").agg(F.count(F.lit(1)).alias("dv"))
        scaled = edges.join(out_degree, "src").join(in_degree, "dst").join(source, "src").withColumn("c", F.sqrt(F.col("du") * F.col("dv")))
        return scaled.groupBy(*keys, "dst").agg(F.array(*[F.sum(F.col("h")[i] / F.col("c")) for i in range(dim)]).alias("h"))
    return edges.join(source, "src").groupBy(*keys, "dst").agg(AGGREGATES[kind](F.col("h"), dim).alias("h"))


def combine_relations(partials: DataFrame, dim: int, kind: str = "sum", keys: tuple[str, ...] = ()) -> DataFrame:
    """(keys..., id, h) over the relations' rows (keys..., relation, dst, h); ``stack`` keeps them side by side by relation name."""
    if kind == "stack":
        rows = partials.groupBy(*keys, F.col("dst").alias("id")).agg(F.array_sort(F.collect_list(F.struct("relation", "h"))).alias("s"))
        return rows.select(*keys, "id", F.flatten(F.transform("s", lambda x: x["h"])).alias("h"))
    return partials.groupBy(*keys, F.col("dst").alias("id")).agg(AGGREGATES[kind](F.col("h"), dim).alias("h"))


def attention(edges: DataFrame, h_src: DataFrame, h_dst: DataFrame, a: np.ndarray, b: np.ndarray, dim: int, slope: float = 0.2) -> DataFrame:
    """(dst, h): softmax over each destination's sources of leaky(a.h_src + b.h_dst), then the weighted sum."""
    score = lambda v, w: sum((v[i] * float(w[i]) for i in range(len(w))), F.lit(0.0))
    left = h_src.select(F.col("id").alias("src"), F.col("h").alias("x"), score(F.col("h"), a).alias("s"))
    right = h_dst.select(F.col("id").alias("dst"), score(F.col("h"), b).alias("t"))
    scored = edges.join(left, "src").join(right, "dst").withColumn("e", leaky(F.col("s") + F.col("t"), slope))
    top = scored.groupBy("dst").agg(F.max("e").alias("m"))
    weighed = scored.join(top, "dst").withColumn("p", F.exp(F.col("e") - F.col("m")))
    return weighed.groupBy("dst").agg(F.array(*[F.sum(F.col("p") * F.col("x")[i]) / F.sum("p") for i in range(dim)]).alias("h"))


@dataclass
class Model:
    """Layers, widths and parameters; parameters are by (layer, relation) or, for HGT, by (layer, role, type or relation)."""

    kind: str
    hidden: int
    layers: int
    params: dict
    slope: float = 0.2


def relation_index(graph: HeteroGraph) -> dict[str, int]:
    return {r.name: i for i, r in enumerate(graph.relations)}


def width_in(graph: HeteroGraph, type_name: str, layer: int, hidden: int) -> int:
    return graph.types[type_name].dim if layer == 1 else hidden


def rgcn(graph: HeteroGraph, hidden: int = 4, layers: int = 2) -> Model:
    """Relational GCN with dyadic weights (deterministic; training starts from its own)."""
    index = relation_index(graph)
    return Model("rgcn", hidden, layers, {(layer, r.name): weight_matrix(index[r.name], layer, width_in(graph, r.src, layer, hidden), hidden) for r in graph.relations for layer in range(1, layers + 1)})


def rgat(graph: HeteroGraph, hidden: int = 4, layers: int = 1) -> Model:
    index, params = relation_index(graph), {}
    for layer in range(1, layers + 1):
        for r in graph.relations:
            n = index[r.name]
            params[layer, r.name] = (
                weight_matrix(n, layer, width_in(graph, r.src, layer, hidden), hidden),
                np.array([weight(n, layer, 40, j) for j in range(hidden)]),
                np.array([weight(n, layer, 50, j) for j in range(graph.types[r.dst].dim)]),
            )
    return Model("rgat", hidden, layers, params)


def hgt(graph: HeteroGraph, hidden: int = 4, layers: int = 1, softmax: str = "per_relation") -> Model:
    """Key, query and value matrices by node type, attention and message matrices by relation."""
    index, params = relation_index(graph), {"softmax": softmax}
    types = sorted(graph.types)
    for layer in range(1, layers + 1):
        for i, t in enumerate(types):
            for role, shift in (("k", 100), ("q", 200), ("v", 300)):
                params[layer, role, t] = weight_matrix(i + shift, layer, graph.types[t].dim if role == "q" else width_in(graph, t, layer, hidden), hidden)
        for r in graph.relations:
            params[layer, "att", r.name] = weight_matrix(index[r.name] + 400, layer, hidden, hidden)
            params[layer, "msg", r.name] = weight_matrix(index[r.name] + 500, layer, hidden, hidden)
    return Model("hgt", hidden, layers, params)


def relation_message(graph: HeteroGraph, model: Model, layer: int, r: Relation, edges: DataFrame, h_src: DataFrame, h_dst: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """(keys..., dst, h): one relation's partial embedding of width ``hidden``."""
    hidden = model.hidden
    if model.kind == "rgcn":
        w = model.params[layer, r.name]
        if linear_order(w.shape[0], hidden) == "transform_first":
            return agg_relation(edges, h_src.select("id", matmul(F.col("h"), w).alias("h")), hidden, "mean", keys)
        return agg_relation(edges, h_src, w.shape[0], "mean", keys).withColumn("h", matmul(F.col("h"), w))
    if model.kind == "rgat":
        w, a, b = model.params[layer, r.name]
        return attention(edges, h_src.select("id", matmul(F.col("h"), w).alias("h")), h_dst, a, b, hidden, model.slope)
    if model.kind == "hgt" and model.params["softmax"] == "per_relation":
        return finish_states(hgt_states(graph, model, layer, r, edges, h_src, h_dst), hidden)
    raise ValueError(model.kind)


def hgt_states(graph: HeteroGraph, model: Model, layer: int, r: Relation, edges: DataFrame, h_src: DataFrame, h_dst: DataFrame) -> DataFrame:
    """(dst, m, s, y): mergeable softmax state of a relation's scaled dot-product attention."""
    d = model.hidden
    k = model.params[layer, "k", r.src] @ model.params[layer, "att", r.name]
    v = model.params[layer, "v", r.src] @ model.params[layer, "msg", r.name]
    left = h_src.select(F.col("id").alias("src"), matmul(F.col("h"), k).alias("key"), matmul(F.col("h"), v).alias("x"))
    right = h_dst.select(F.col("id").alias("dst"), matmul(F.col("h"), model.params[layer, "q", r.dst]).alias("query"))
    scored = edges.join(left, "src").join(right, "dst").withColumn("e", sum((F.col("key")[i] * F.col("query")[i] for i in range(d)), F.lit(0.0)) / float(np.sqrt(d)))
    top = scored.groupBy("dst").agg(F.max("e").alias("m"))
    weighed = scored.join(top, "dst").withColumn("p", F.exp(F.col("e") - F.col("m")))
    return weighed.groupBy("dst").agg(F.max("m").alias("m"), F.sum("p").alias("s"), F.array(*[F.sum(F.col("p") * F.col("x")[i]) for i in range(d)]).alias("y"))


def merge_states(states: DataFrame, dim: int) -> DataFrame:
    """Softmax states of several relations or parts into one: exact, in any order."""
    top = states.groupBy("dst").agg(F.max("m").alias("top"))
    scaled = states.join(top, "dst").withColumn("c", F.exp(F.col("m") - F.col("top")))
    return scaled.groupBy("dst").agg(F.max("top").alias("m"), F.sum(F.col("c") * F.col("s")).alias("s"), F.array(*[F.sum(F.col("c") * F.col("y")[i]) for i in range(dim)]).alias("y"))


def finish_states(states: DataFrame, dim: int) -> DataFrame:
    return states.select("dst", F.transform("y", lambda x: x / F.col("s")).alias("h"))


def layer_of(graph: HeteroGraph, model: Model, layer: int, h: dict[str, DataFrame], type_name: str, relations: list[Relation], activate: bool = True) -> DataFrame:
    """(id, h) of one type after a layer; nodes without neighbours get zeros."""
    mine = [r for r in relations if r.dst == type_name]
    if model.kind == "hgt":
        states = [hgt_states(graph, model, layer, r, graph.edges[r], h[r.src], graph.initial(r.dst)) for r in mine]
        if model.params["softmax"] == "cross_relation":
            parts = [finish_states(merge_states(reduce(DataFrame.unionByName, states), model.hidden), model.hidden)]
        else:
            parts = [finish_states(s, model.hidden) for s in states]
    else:
        parts = [relation_message(graph, model, layer, r, graph.edges[r], h[r.src], graph.initial(r.dst)) for r in mine]
    everyone = graph.nodes[type_name].select("id")
    if not parts:
        return everyone.withColumn("h", zeros(model.hidden))
    joined = combine_relations(reduce(DataFrame.unionByName, parts), model.hidden)
    out = everyone.join(joined, "id", "left").select("id", F.coalesce("h", zeros(model.hidden)).alias("h"))
    return out.withColumn("h", relu(F.col("h"))) if activate else out


def forward(graph: HeteroGraph, model: Model, type_name: str | None = None) -> DataFrame:
    """Fetch-first forward pass over full neighbourhoods: only the types and relations that reach the asked type are computed."""
    known: dict[tuple[str, int], DataFrame] = {}

    def embed(t: str, layer: int) -> DataFrame:
        if (t, layer) not in known:
            if layer == 0:
                known[t, layer] = graph.initial(t)
            else:
                mine = [r for r in graph.relations if r.dst == t]
                need = {r.src for r in mine}
                known[t, layer] = layer_of(graph, model, layer, {s: embed(s, layer - 1) for s in need}, t, mine)
        return known[t, layer]

    return embed(type_name or graph.target, model.layers)


def vertex_cut(edges: DataFrame, q: int, by: str = "src") -> DataFrame:
    """Edges (src, dst, cut) of an oversized slice in ``q`` balanced pieces by one end."""
    return edges.withColumn("cut", F.pmod(F.xxhash64(by), F.lit(q)).cast("int"))


def agg_cut(cut: DataFrame, h: DataFrame, dim: int, kind: str = "mean") -> DataFrame:
    """(dst, h) of a cut slice: each piece aggregates what it holds, then the pieces of a destination merge; exact for sum, mean and max."""
    source = h.select(F.col("id").alias("src"), "h")
    part = vector_max if kind == "max" else vector_sum
    local = cut.join(source, "src").groupBy("dst", "cut").agg(part(F.col("h"), dim).alias("h"), F.count(F.lit(1)).alias("n"))
    merged = local.groupBy("dst").agg(part(F.col("h"), dim).alias("h"), F.sum("n").alias("n"))
    return merged.select("dst", F.transform("h", lambda x: x / F.col("n")).alias("h") if kind == "mean" else "h")


def metapath_mean(graph: HeteroGraph, path: list[str], dim: int) -> DataFrame:
    """(id, h): mean feature over the ends of a metapath, computed once before training by the fusion model."""
    from .graph import metapath_pairs

    pairs = metapath_pairs(graph, path, with_counts=True)
    source = graph.initial(graph.relation(path[0]).src).select(F.col("id").alias("src"), "h")
    joined = pairs.join(source, "src")
    total = F.sum("n")
    return joined.groupBy(F.col("dst").alias("id")).agg(F.array(*[F.sum(F.col("n") * x) / total for x in dim_of(F.col("h"), dim)]).alias("h"))


def metapath_fusion(graph: HeteroGraph, paths: list[list[str]], dim: int, hidden: int = 4, out: int | None = None) -> DataFrame:
    """(id, h): each metapath's mean features through a linear map, added up and activated; with ``out``, a second linear map makes it a
    two-layer perceptron over the fused paths.  Targets without instances add nothing."""
    parts = [metapath_mean(graph, p, dim).select(F.col("id").alias("dst"), matmul(F.col("h"), weight_matrix(i, 1, dim, hidden)).alias("h")) for i, p in enumerate(paths)]
    joined = combine_relations(reduce(DataFrame.unionByName, parts), hidden)
    fused = graph.nodes[graph.target].select("id").join(joined, "id", "left").select("id", relu(F.coalesce("h", zeros(hidden))).alias("h"))
    return fused if out is None else fused.select("id", matmul(F.col("h"), weight_matrix(len(paths), 2, hidden, out)).alias("h"))
