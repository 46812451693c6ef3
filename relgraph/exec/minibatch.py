"""Mini-batch execution on sampled blocks, relation-first or fetch-first, forward and backward, for every model of ``exec.models``.

A mini-batch is a bounded unit: its blocks fit one task.  A table of task inputs holds, for each (batch, part), the sampled edges of the part's
relations and the feature rows they read; from it

1. every (batch, part) computes its inner embeddings and its partial state of the targets, and ships one row for each target it reaches;
2. every batch merges its partials at the designated worker and finishes the layer, the head, the loss, and the gradient of each partial;
3. every (batch, part) gets those back and computes the gradients of its own parameters and learnable rows.

Relation-first execution has a part for each part of a schema-tree plan and reads features where they are; only steps 1 to 2 and 2 to 3
cross parts.  Fetch-first execution has one part that holds every relation, with the features of nodes that a node partition put elsewhere
fetched from there or from a cache.  All batches of a step run side by side; no activation outlives its task, so a lost executor costs a
recomputation only.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import HeteroGraph
from ..partition.schema_tree import Plan
from ..sample import designated_worker, sample_khop
from ..sources.folders import shared_folder
from . import tape
from .models import Edges, HeteroModel, Params
from .tape import Var

#: ``hop`` -1: a target that needs a self loop (name = type, src = id); 0: a feature row (name = type, src = id, dst = how it was reached); else an edge of that hop (name = relation).
INPUT = "batch_id long, part_id int, hop int, name string, src long, dst long, feat array<double>"
STATE = "batch_id long, part_id int, dst long, state array<double>"
BACK = "batch_id long, part_id int, dst long, grad array<double>, loss double, hits long, n long"
GRAD = "what string, part_id int, id long, value array<double>"
LOCAL, CACHED, REMOTE = 0, 1, 2
VIA = {LOCAL: "local", CACHED: "cache", REMOTE: "remote"}


@dataclass(frozen=True)
class Layout:
    """What a task has to know of the graph."""

    ends: dict[str, tuple[str, str]]
    dims: dict[str, int]
    learnable: frozenset[str]
    target: str

    @classmethod
    def of(cls, graph: HeteroGraph) -> Layout:
        return cls({r.name: (r.src, r.dst) for r in graph.relations}, {t: x.dim for t, x in graph.types.items()}, frozenset(t for t, x in graph.types.items() if x.learnable), graph.target)


def roots_of(graph: HeteroGraph, plan: Plan | None) -> dict[str, int]:
    """The part that holds each relation into the target."""
    return {r.name: plan.trees[r.name] if plan else 0 for r in graph.relations if r.dst == graph.target}


def part_edges(graph: HeteroGraph, hops: Sequence[DataFrame], roots: dict[str, int]) -> list[DataFrame]:
    """Each hop's edges by the part that computes them: (batch_id, part_id, relation, src_type, dst_type, src, dst)."""
    owner = graph.spark.createDataFrame(sorted(roots.items()), "relation string, part_id int")
    out = [hops[0].join(F.broadcast(owner), "relation")]
    for hop in hops[1:]:
        front = out[-1].select("batch_id", "part_id", F.col("src_type").alias("dst_type"), F.col("src").alias("dst")).distinct()
        out.append(hop.join(front, ["batch_id", "dst_type", "dst"]))
    return [e.select("batch_id", "part_id", "relation", "src_type", "dst_type", "src", "dst") for e in out]


def features(graph: HeteroGraph, rows: dict[str, DataFrame] | None = None) -> DataFrame:
    """(name, src, feat) of all types; ``rows``: learnable rows (id, w) that replace the initial ones."""
    rows = rows or {}
    one = lambda t: rows[t].select("id", F.col("w").alias("h")) if t in rows else graph.initial(t)
    return reduce(DataFrame.unionByName, [one(t).select(F.lit(t).alias("name"), F.col("id").alias("src"), F.col("h").cast("array<double>").alias("feat")) for t in sorted(graph.types)])


def task_inputs(graph: HeteroGraph, hops: Sequence[DataFrame], model: HeteroModel, plan: Plan | None = None, rows: dict[str, DataFrame] | None = None, node_part: DataFrame | None = None, cache: DataFrame | None = None, p: int = 2, batch: DataFrame | None = None) -> DataFrame:
    """The table of task inputs, written once in the shared folder.

    Fetch-first: ``batch_id mod p`` is the worker of a batch (``measures.keyed_by_worker``), ``node_part`` says where feature rows are and ``cache``
    (part, type, id, or type, id for all workers) which of them a worker holds besides; every feature row notes how it was reached.  Models with a self loop need ``batch`` (batch_id, id):
    the first part adds it for every target.
    """
    edges = part_edges(graph, hops, roots_of(graph, plan))
    reads = [edges[-1].select("batch_id", "part_id", F.col("src_type").alias("name"), "src")]
    if model.uses_destination:
        reads += [e.select("batch_id", "part_id", F.col("dst_type").alias("name"), F.col("dst").alias("src")) for e in edges]
    loops = []
    if getattr(model, "self_loop", False):
        own = batch.select("batch_id", F.lit(min(roots_of(graph, plan).values())).alias("part_id"), F.lit(graph.target).alias("name"), F.col("id").alias("src"))
        reads.append(own)
        loops.append(own.select("batch_id", "part_id", F.lit(-1).alias("hop"), "name", "src", F.lit(0).cast("long").alias("dst"), F.lit(None).cast("array<double>").alias("feat")))
    wanted = reduce(DataFrame.unionByName, reads).distinct()
    via = F.lit(LOCAL)
    if node_part is not None:
        wanted = wanted.join(node_part.select(F.col("type").alias("name"), F.col("id").alias("src"), "part"), ["name", "src"])
        worker = F.pmod("batch_id", F.lit(p))
        via = F.when(F.col("part") == worker, LOCAL).otherwise(REMOTE)
        if cache is not None:
            held = cache.select(F.col("type").alias("name"), F.col("id").alias("src"), *([F.col("part").alias("at")] if "part" in cache.columns else []), F.lit(True).alias("held"))
            on = (wanted["name"] == held["name"]) & (wanted["src"] == held["src"])
            if "part" in cache.columns:
                on &= worker == held["at"]
            wanted = wanted.join(held, on, "left").select(wanted["*"], "held")
            via = F.when(F.col("part") == worker, LOCAL).when(F.col("held"), CACHED).otherwise(REMOTE)
    nodes = wanted.withColumn("via", via.cast("long")).join(features(graph, rows), ["name", "src"])
    nodes = nodes.select("batch_id", "part_id", F.lit(0).alias("hop"), "name", "src", F.col("via").alias("dst"), "feat")
    none = F.lit(None).cast("array<double>").alias("feat")
    lines = [e.select("batch_id", "part_id", F.lit(k).alias("hop"), F.col("relation").alias("name"), "src", "dst", none) for k, e in enumerate(edges, 1)]
    folder = shared_folder(graph.spark, "minibatch")
    reduce(DataFrame.unionByName, [nodes, *lines, *loops]).write.parquet(folder)
    return graph.spark.read.schema(INPUT).parquet(folder)


class Block:
    """One (batch, part): positions instead of ids, then the model's states from the deepest hop up to the targets."""

    def __init__(self, table: pa.Table, layout: Layout, model: HeteroModel, params: Params):
        self.layout, self.model = layout, model
        self.params = {k: Var(v) for k, v in params.items()}
        hop, src, dst = (table[c].to_numpy() for c in ("hop", "src", "dst"))
        names = pc.dictionary_encode(table["name"].combine_chunks())
        words, code = names.dictionary.to_pylist(), names.indices.to_numpy()
        self.edges: dict[tuple[int, str], tuple[np.ndarray, np.ndarray]] = {}
        self.ids, self.rows = {}, {}
        feats, looped = table["feat"].combine_chunks(), np.zeros(0, np.int64)
        for c, name in enumerate(words):
            mine = code == c
            for k in np.unique(hop[mine]):
                at = np.flatnonzero(mine & (hop == k))
                if k < 0:
                    looped = src[at]
                elif k:
                    self.edges[int(k), name] = (src[at], dst[at])
                else:
                    at = at[np.argsort(src[at], kind="stable")]
                    self.ids[name] = src[at]
                    self.rows[name] = Var(feats.take(pa.array(at)).flatten().to_numpy().reshape(len(at), layout.dims[name]))
        self.fronts: list[dict[str, np.ndarray]] = [{layout.target: self._unique([looped, *(d for (k, _), (_, d) in self.edges.items() if k == 1)])}]
        self.leads = len(looped) > 0
        for depth in range(1, model.layers + 1):
            by_type: dict[str, list[np.ndarray]] = {}
            for (k, name), (s, _) in self.edges.items():
                if k == depth:
                    by_type.setdefault(layout.ends[name][0], []).append(s)
            self.fronts.append({t: self._unique(x) for t, x in by_type.items()})
        self.targets, self.state = self.fronts[0][layout.target], self._forward()

    @staticmethod
    def _unique(parts: list[np.ndarray]) -> np.ndarray:
        return np.unique(np.concatenate(parts)) if parts else np.zeros(0, np.int64)

    def _inputs(self, t: str, ids: np.ndarray) -> Var:
        return tape.gather(self.rows[t], np.searchsorted(self.ids[t], ids))

    def _forward(self) -> Var:
        model, depth = self.model, self.model.layers
        h = {t: self._inputs(t, ids) for t, ids in self.fronts[depth].items()}
        out = Var(np.zeros((0, model.width)))
        for d in range(depth - 1, -1, -1):
            new = {}
            for t, ids in self.fronts[d].items():
                x = self._inputs(t, ids) if model.uses_destination else None
                states = []
                for (k, name), (s, to) in sorted(self.edges.items()):
                    if k == d + 1 and self.layout.ends[name][1] == t:
                        source = self.layout.ends[name][0]
                        e = Edges(np.searchsorted(self.fronts[d + 1][source], s), np.searchsorted(ids, to), len(ids))
                        states.append(model.message(self.params, depth - d, name, h[source], x, e))
                own = model.self_state(self.params, depth - d, t, x) if d or self.leads else None
                out = model.merge(states + ([own] if own is not None else []), len(ids))
                new[t] = model.finish(out) if d else out
            h = new
        return out


def _rows(columns: list, schema: str) -> pa.Table:
    types = {"long": pa.int64(), "int": pa.int32(), "string": pa.string(), "double": pa.float64(), "array<double>": pa.list_(pa.float64())}
    fields = [x.split() for x in schema.split(", ")]
    return pa.Table.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, types[t]) for c, (_, t) in zip(columns, fields, strict=True)], names=[n for n, _ in fields])


def _matrix(m: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.arange(len(m) + 1, dtype=np.int32) * (m.shape[1] if m.ndim > 1 else 0)), pa.array(np.ascontiguousarray(m).reshape(-1)))


def partials(inputs: DataFrame, graph: HeteroGraph, model: HeteroModel, params: Params) -> DataFrame:
    """Step 1: (batch_id, part_id, dst, state), a row for each target a part reaches."""
    layout = Layout.of(graph)

    def work(table: pa.Table) -> pa.Table:
        b = Block(table, layout, model, params)
        n = len(b.targets)
        return _rows([[table["batch_id"][0].as_py()] * n, [table["part_id"][0].as_py()] * n, b.targets, _matrix(b.state.value)], STATE)

    return inputs.groupBy("batch_id", "part_id").applyInArrow(work, STATE)


def _merged(dst: np.ndarray, part: np.ndarray, state: np.ndarray, ids: np.ndarray, model: HeteroModel) -> tuple[Var, list[tuple[np.ndarray, Var]]]:
    """The state of every target from its parts' rows, and each part's rows as a leaf."""
    leaves, spread = [], []
    order = np.argsort(ids)
    for k in np.unique(part):
        at = np.flatnonzero(part == k)
        leaf = Var(state[at])
        to = order[np.searchsorted(ids, dst[at], sorter=order)]
        full = tape.segment_sum(leaf, to, len(ids))
        if model.width > model.hidden:  # rows a part does not reach must not look like a maximum of 0
            empty = np.bincount(to, minlength=len(ids)) == 0
            full = tape.add(full, Var(np.where(empty[:, None] & (np.arange(model.width) < (model.width - model.hidden) // 2)[None, :], -np.inf, 0.0))) if getattr(model, "softmax", "") == "cross_relation" else full
        leaves.append((at, leaf))
        spread.append(full)
    return model.merge(spread, len(ids)), leaves


def embeddings(states: DataFrame, batch: DataFrame, model: HeteroModel) -> DataFrame:
    """(batch_id, id, h): step 2 without a loss; ``batch`` is (batch_id, id)."""
    rows = states.select("batch_id", "part_id", "dst", "state").unionByName(batch.select("batch_id", F.lit(-1).alias("part_id"), F.col("id").alias("dst"), F.lit(None).cast("array<double>").alias("state")))

    def work(table: pa.Table) -> pa.Table:
        part, dst = table["part_id"].to_numpy(), table["dst"].to_numpy()
        ids = np.sort(dst[part < 0])
        at = np.flatnonzero(part >= 0)
        state = table["state"].combine_chunks().take(pa.array(at)).flatten().to_numpy().reshape(len(at), model.width)
        h = model.finish(_merged(dst[at], part[at], state, ids, model)[0]).value
        return _rows([[table["batch_id"][0].as_py()] * len(ids), ids, _matrix(h)], "batch_id long, id long, h array<double>")

    return rows.groupBy("batch_id").applyInArrow(work, "batch_id long, id long, h array<double>")


def _losses(states: DataFrame, batch: DataFrame, model: HeteroModel, head: np.ndarray, n_step: int) -> DataFrame:
    """Step 2: gradients of the partials, and one row for each batch with part -1 (loss, hits, targets, gradient of the head)."""
    none = F.lit(None)
    rows = states.withColumn("label", none.cast("int")).unionByName(batch.select("batch_id", F.lit(-1).alias("part_id"), F.col("id").alias("dst"), none.cast("array<double>").alias("state"), F.col("label").cast("int").alias("label")))

    def work(table: pa.Table) -> pa.Table:
        part, dst = table["part_id"].to_numpy(), table["dst"].to_numpy()
        order = np.flatnonzero(part < 0)
        order = order[np.argsort(dst[order])]
        ids, label = dst[order], table["label"].combine_chunks().take(pa.array(order)).to_numpy(zero_copy_only=False).astype(np.int64)
        at = np.flatnonzero(part >= 0)
        state = table["state"].combine_chunks().take(pa.array(at)).flatten().to_numpy().reshape(len(at), model.width)
        merged, leaves = _merged(dst[at], part[at], state, ids, model)
        weights = Var(head)
        z = tape.matmul(model.finish(merged), weights)
        top = z.value.max(axis=1, keepdims=True)
        e = np.exp(z.value - top)
        soft = e / e.sum(axis=1, keepdims=True)
        row = np.arange(len(ids))
        loss = float((np.log(e.sum(axis=1)) + top[:, 0] - z.value[row, label]).sum())
        delta = soft.copy()
        delta[row, label] -= 1
        tape.backward(z, delta / n_step)
        grad = np.zeros((len(at), model.width))
        for rows_of, leaf in leaves:
            if leaf.grad is not None:
                grad[rows_of] = leaf.grad
        batch_id, m = table["batch_id"][0].as_py(), len(at)
        blank = [None] * m
        gone = _rows([[batch_id] * m, part[at], dst[at], _matrix(grad), blank, blank, blank], BACK)
        own = _rows([[batch_id], [-1], [None], [weights.grad.reshape(-1).tolist()], [loss], [int((z.value.argmax(axis=1) == label).sum())], [len(ids)]], BACK)
        return pa.concat_tables([gone, own])

    return rows.groupBy("batch_id").applyInArrow(work, BACK)


def _gradients(inputs: DataFrame, back: DataFrame, graph: HeteroGraph, model: HeteroModel, params: Params, learn_rows: bool) -> DataFrame:
    """Step 3: (what, part_id, id, value) gradients, of parameters by key and of learnable rows by type and id."""
    layout = Layout.of(graph)

    def work(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows or not right.num_rows:
            return _rows([[]] * 4, GRAD)
        b = Block(left, layout, model, params)
        dst = right["dst"].to_numpy()
        order = np.argsort(dst)
        grad = right["grad"].combine_chunks().take(pa.array(order)).flatten().to_numpy().reshape(len(order), model.width)
        tape.backward(b.state, grad)
        part = left["part_id"][0].as_py()
        found = [(repr(k), part, None, v.grad.reshape(-1)) for k, v in b.params.items() if v.grad is not None]
        if learn_rows:
            for t, v in b.rows.items():
                if t in layout.learnable and v.grad is not None:
                    found += [(t, part, int(i), g) for i, g in zip(b.ids[t], v.grad, strict=True)]
        return _rows(list(map(list, zip(*found, strict=True))) if found else [[]] * 4, GRAD)

    return inputs.groupBy("batch_id", "part_id").cogroup(back.where("part_id >= 0").groupBy("batch_id", "part_id")).applyInArrow(work, GRAD)


def _added(grads: DataFrame) -> DataFrame:
    """(what, value, parts): a key's gradients added up in one task, and the parts that have the parameter."""

    def work(table: pa.Table) -> pa.Table:
        values = table["value"].combine_chunks()
        total = values.flatten().to_numpy().reshape(table.num_rows, -1).sum(axis=0)
        return _rows([[table["what"][0].as_py()], [total.tolist()], [len(np.unique(table["part_id"].to_numpy()))]], "what string, value array<double>, parts int")

    return grads.where("id IS NULL").groupBy("what").applyInArrow(work, "what string, value array<double>, parts int")


@dataclass
class StepResult:
    """Loss, accuracy and gradients of one step; ``shared_bytes`` is what parts exchange for parameters that several hold."""

    loss: float
    accuracy: float
    grads: Params
    row_grads: dict[str, DataFrame] = field(default_factory=dict)
    shared_bytes: int = 0
    partial_rows: int = 0
    part_rows: DataFrame | None = None


def step(graph: HeteroGraph, inputs: DataFrame, batch: DataFrame, model: HeteroModel, params: Params, learn_rows: bool = False) -> StepResult:
    """Forward and backward over ``batch`` (batch_id, id, label), all of whose mini-batches form one step."""
    spark, folder = graph.spark, shared_folder(graph.spark, "step")
    body = {k: v for k, v in params.items() if k != ("head",)}
    n = batch.count()
    partials(inputs, graph, model, body).write.parquet(f"{folder}/states")
    states = spark.read.schema(STATE).parquet(f"{folder}/states")
    _losses(states, batch, model, params["head",], n).write.parquet(f"{folder}/back")
    back = spark.read.schema(BACK).parquet(f"{folder}/back")
    own = back.where("part_id < 0").select("loss", "hits", "grad").toArrow()  # a row for each mini-batch of the step
    grads: Params = {("head",): own["grad"].combine_chunks().flatten().to_numpy().reshape(-1, *params["head",].shape).sum(axis=0)}
    _gradients(inputs, back, graph, model, body, learn_rows).write.parquet(f"{folder}/grads")
    found = spark.read.schema(GRAD).parquet(f"{folder}/grads")
    names, shared = {repr(k): k for k in body}, 0
    for r in _added(found).collect():
        grads[names[r["what"]]] = np.array(r["value"]).reshape(body[names[r["what"]]].shape)
        shared += 2 * (r["parts"] - 1) * len(r["value"]) * 4
    row_grads = {}
    if learn_rows:
        for t, x in graph.types.items():
            if x.learnable:
                row_grads[t] = found.where((F.col("what") == t) & F.col("id").isNotNull()).groupBy("id").agg(F.array(*[F.sum(F.col("value")[i]) for i in range(x.dim)]).alias("g"))
    return StepResult(sum(own["loss"].to_pylist()) / n, sum(own["hits"].to_pylist()) / n, grads, row_grads, shared, 0, states)


def forward(graph: HeteroGraph, batch: DataFrame, model: HeteroModel, params: Params, fanouts: Sequence[int | None], plan: Plan | None = None, seed: int = 0, epoch: int = 0, hops: Sequence[DataFrame] | None = None, inputs: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """((batch_id, id, h), partials (batch_id, part_id, dst, state)) over sampled blocks."""
    if inputs is None:
        inputs = task_inputs(graph, hops or sample_khop(graph, batch, fanouts, seed, epoch, store=True), model, plan, batch=batch)
    folder = shared_folder(graph.spark, "partials")
    partials(inputs, graph, model, {k: v for k, v in params.items() if k != ("head",)}).write.parquet(folder)
    states = graph.spark.read.schema(STATE).parquet(folder)
    return embeddings(states, batch, model), states


def crossing(states: DataFrame, p: int, seed: int = 0) -> DataFrame:
    """Partials that leave their part for the batch's designated worker."""
    return states.where(F.col("part_id") != designated_worker(F.col("batch_id"), p, seed))


def crossing_counts(graph: HeteroGraph, batch: DataFrame, plan: Plan, p: int, seed: int = 0) -> DataFrame:
    """(part_id, shipped): how many rows ``crossing`` has for models without a self loop, counted from the edges and batches instead of running the pass.

    A part ships a row for each target that an edge of its relations reaches; of those edges at least one is drawn, so fanouts and deeper hops do not matter.
    """
    roots = roots_of(graph, plan)
    ends = [graph.repeated.get(r, graph.edges[r]).select(F.lit(roots[r.name]).alias("part_id"), F.col("dst").alias("id")) for r in graph.relations if r.name in roots]
    reached = reduce(DataFrame.unionByName, ends).distinct()
    away = batch.select("id", "batch_id", designated_worker(F.col("batch_id"), p, seed).alias("worker"))
    return reached.join(away, "id").where("part_id <> worker").groupBy("part_id").agg(F.count(F.lit(1)).alias("shipped"))


def fetched(inputs: DataFrame) -> DataFrame:
    """(type, local, cache, remote): feature rows the tasks read, by how they were reached."""
    reads = inputs.where("hop = 0")
    return reads.groupBy(F.col("name").alias("type")).agg(*[F.count_if(F.col("dst") == k).alias(v) for k, v in VIA.items()])


class LearnableTable:
    """Learnable rows of one type: the start of a row is a function of its id, and each update writes the touched rows only.

    A version is a folder ``step=``; a row's latest version counts.  ``compact`` merges versions.
    """

    def __init__(self, graph: HeteroGraph, type_name: str, folder: str | None = None):
        self.graph, self.type, self.folder = graph, type_name, folder or shared_folder(graph.spark, f"rows-{type_name}")
        self.updates, self.versions = 0, []

    def _latest(self) -> DataFrame | None:
        if not self.versions:
            return None
        d = self.graph.spark.read.schema("id long, w array<double>, m array<double>, v array<double>, step int").parquet(*[f"{self.folder}/{x}" for x in self.versions])
        return d.groupBy("id").agg(F.max("step").alias("step"), F.max_by(F.struct("w", "m", "v"), "step").alias("x")).select("id", "x.*", "step")

    def read(self, ids: DataFrame | None = None) -> DataFrame:
        """(id, w, m, v) of all rows, or of ``ids``."""
        base = self.graph.initial(self.type)
        if ids is not None:
            base = base.join(ids.select("id").distinct(), "id", "left_semi")
        zero = F.transform("h", lambda x: F.lit(0.0))
        late = self._latest()
        if late is None:
            return base.select("id", F.col("h").alias("w"), zero.alias("m"), zero.alias("v"))
        return base.join(late, "id", "left").select("id", F.coalesce("w", "h").alias("w"), F.coalesce("m", zero).alias("m"), F.coalesce("v", zero).alias("v"))

    def apply(self, grads: DataFrame, lr: float = 0.01) -> None:
        """Adam on the rows that ``grads`` (id, g) names."""
        from .train import adam_rows

        self.updates += 1
        adam_rows(self.read(grads), grads, lr, t=self.updates).withColumn("step", F.lit(self.updates)).write.parquet(f"{self.folder}/step={self.updates}")
        self.versions.append(f"step={self.updates}")

    def compact(self) -> None:
        """Merges all versions into one."""
        late = self._latest()
        if late is not None and len(self.versions) > 1:
            late.write.parquet(f"{self.folder}/upto={self.updates}")
            self.versions = [f"upto={self.updates}"]


def train(graph: HeteroGraph, model: HeteroModel, params: Params, batch: DataFrame, fanouts: Sequence[int | None], steps: int, per_step: int = 1, plan: Plan | None = None, lr: float = 0.01, learn_rows: bool = False, seed: int = 0, draws: dict[int, list[DataFrame]] | None = None) -> list[StepResult]:
    """``steps`` steps of ``per_step`` mini-batches each over ``batch`` (batch_id, id, label), epoch after epoch; parameters by Adam.

    An epoch's samples are drawn once and kept in the shared folder; ``draws`` takes them by epoch, so that runs over the same batches, fanouts and
    seed can share them.
    """
    from .train import adam_dense

    n = batch.agg(F.max("batch_id")).first()[0] + 1
    rows = {t: LearnableTable(graph, t) for t, x in graph.types.items() if x.learnable} if learn_rows else {}
    state: dict = {}
    done: list[StepResult] = []
    draws = {} if draws is None else draws
    for i in range(steps):
        epoch, first = divmod(i * per_step, n)
        if epoch not in draws:
            draws[epoch] = sample_khop(graph, batch, fanouts, seed, epoch, store=True)
        hops = draws[epoch]
        here = F.col("batch_id").between(first, first + per_step - 1)
        now = {t: r.read() for t, r in rows.items()}
        inputs = task_inputs(graph, [h.where(here) for h in hops], model, plan, now, batch=batch.where(here))
        result = step(graph, inputs, batch.where(here), model, params, learn_rows)
        for k, g in result.grads.items():
            params[k] = adam_dense(params[k], g, state, k, lr)
        for t, r in rows.items():
            r.apply(result.row_grads[t], lr)
        done.append(result)
    return done
