"""Relation-first execution: parts aggregate the relations they own and ship one partial vector for each boundary node."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.vectors import relu, vector_sum, zeros
from ..graph import HeteroGraph
from ..layers import Model, relation_message
from ..partition.schema_tree import Plan


def local_combine(parts: list[DataFrame], hidden: int, keys: tuple[str, ...] = ()) -> DataFrame:
    """Sums a part's relations before anything is sent: (keys..., dst, h)."""
    return reduce(DataFrame.unionByName, parts).groupBy(*keys, "dst").agg(vector_sum(F.col("h"), hidden).alias("h"))


def _activated(graph: HeteroGraph, type_name: str, summed: DataFrame, hidden: int) -> DataFrame:
    out = graph.nodes[type_name].select("id").join(summed.withColumnRenamed("dst", "id"), "id", "left")
    return out.select("id", relu(F.coalesce("h", zeros(hidden))).alias("h"))


def forward(graph: HeteroGraph, plan: Plan, model: Model) -> tuple[DataFrame, DataFrame]:
    """(embeddings of the target, partials that cross parts (layer, part_id, dst)), exchanging the top layer only.

    A part holds the relations of whole sub-metatrees, so every incoming relation of an inner vertex is local and inner embeddings
    never leave it.  A softmax across relations needs states instead of sums; ``exec.minibatch`` ships those.
    """
    target, k = plan.targets[0], model.layers
    sent = []
    for part in range(plan.p):
        own = graph.only([r for r in graph.relations if r.name in plan.relations[part]])
        known: dict[tuple[str, int], DataFrame] = {}

        def embed(t: str, layer: int, own=own, known=known) -> DataFrame:
            if layer == 0:
                return graph.initial(t)
            if (t, layer) not in known:
                mine = [r for r in own.relations if r.dst == t]
                parts = [relation_message(graph, model, layer, r, own.edges[r], embed(r.src, layer - 1), graph.initial(t)) for r in mine]
                known[t, layer] = _activated(graph, t, local_combine(parts, model.hidden), model.hidden) if parts else graph.nodes[t].select("id", zeros(model.hidden).alias("h"))
            return known[t, layer]

        roots = sorted({t.split("|")[-1] for t, i in plan.trees.items() if i == part})
        if roots:
            parts = [relation_message(graph, model, k, r, graph.edges[r], embed(r.src, k - 1), graph.initial(target)) for r in graph.relations if r.name in roots]
            sent.append(local_combine(parts, model.hidden).withColumn("part_id", F.lit(part)))
    partials = reduce(DataFrame.unionByName, sent)
    summed = partials.groupBy("dst").agg(vector_sum(F.col("h"), model.hidden).alias("h"))
    return _activated(graph, target, summed, model.hidden), partials.select(F.lit(k).alias("layer"), "part_id", "dst")


def forward_all_layers(graph: HeteroGraph, owner: dict[str, int], model: Model) -> tuple[DataFrame, DataFrame]:
    """The same over a plain relation partition (relation -> part), exchanging partials of every type at every layer."""
    h = {t: graph.initial(t) for t in graph.types}
    messages = []
    for layer in range(1, model.layers + 1):
        new = {}
        for t in graph.types if layer < model.layers else [graph.target]:
            sent = []
            for part in sorted({owner[r.name] for r in graph.relations if r.dst == t}):
                parts = [relation_message(graph, model, layer, r, graph.edges[r], h[r.src], graph.initial(t)) for r in graph.relations if r.dst == t and owner[r.name] == part]
                sent.append(local_combine(parts, model.hidden).withColumn("part_id", F.lit(part)))
            if sent:
                partials = reduce(DataFrame.unionByName, sent)
                messages.append(partials.select(F.lit(layer).alias("layer"), F.lit(t).alias("type"), "part_id", "dst"))
                new[t] = _activated(graph, t, partials.groupBy("dst").agg(vector_sum(F.col("h"), model.hidden).alias("h")), model.hidden)
            else:
                new[t] = graph.nodes[t].select("id", zeros(model.hidden).alias("h"))
        h = new
    return h[graph.target], reduce(DataFrame.unionByName, messages)
