"""Mini-batch execution: equal executions, gradients against finite differences, user aggregates, learnable tables."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from relgraph import catalog, layers, sample
from relgraph.exec import minibatch as mb
from relgraph.exec import models, tape
from relgraph.metrics import measures
from relgraph.partition import nodes as parts
from relgraph.partition import schema_tree as st
from relgraph.queries.methods import order_batches, small_graph

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def g1(spark):
    return small_graph(spark, SF, catalog.G1_BASE)


@pytest.fixture(scope="module")
def batch(spark, g1):
    return order_batches(spark, SF, 512).join(g1.labels, "id").select("batch_id", "id", "label").persist()


KINDS = {
    "rgcn": lambda g: models.RGCN(g, 8, 2),
    "rgcn_loop": lambda g: models.RGCN(g, 8, 2, self_loop=True),
    "rgat": lambda g: models.RGAT(g, 8, 2, heads=2),
    "hgt": lambda g: models.HGT(g, 8, 2, heads=2),
    "hgt_cross": lambda g: models.HGT(g, 8, 2, heads=2, softmax="cross_relation"),
}


def table(frame):
    return {(r["batch_id"], r["id"]): np.array(r["h"]) for r in frame.collect()}


@pytest.mark.parametrize("kind", KINDS)
def test_executions_agree_step_by_step(spark, g1, batch, kind):
    """Embeddings, loss and every gradient are the same with one part and with the parts of a plan."""
    model = KINDS[kind](g1)
    params = model.initial(5, seed=3)
    plan = st.partition(g1, 2)
    hops = sample.sample_khop(g1, batch, (4, 3))
    results = []
    for x in (None, plan):
        inputs = mb.task_inputs(g1, hops, model, x, batch=batch)
        h, states = mb.forward(g1, batch.select("batch_id", "id"), model, params, (4, 3), x, inputs=inputs)
        results.append((table(h), mb.step(g1, inputs, batch, model, params, learn_rows=True), states))
    (a, sa, _), (b, sb, states) = results
    assert a.keys() == b.keys() and len(a) == batch.count()
    assert max(np.abs(a[k] - b[k]).max() for k in a) < 1e-9 and max(np.abs(v).max() for v in a.values()) > 1e-3
    assert sa.loss == pytest.approx(sb.loss, abs=1e-9) and sa.accuracy == sb.accuracy
    assert sa.grads.keys() == sb.grads.keys()
    for k in sa.grads:
        assert np.allclose(sa.grads[k], sb.grads[k], atol=1e-9), k
    for t in sa.row_grads:
        x, y = ({r["id"]: np.array(r["g"]) for r in s.row_grads[t].collect()} for s in (sa, sb))
        assert x.keys() == y.keys() and all(np.allclose(x[i], y[i], atol=1e-9) for i in x)
    assert sa.shared_bytes == 0 and 0 < mb.crossing(states, 2).count() <= states.count()


@pytest.mark.parametrize("kind", ["rgcn_loop", "rgat", "hgt_cross"])
def test_gradients_equal_finite_differences(spark, g1, batch, kind):
    model = KINDS[kind](g1)
    params = model.initial(5, seed=4)
    few = batch.where("batch_id = 0 and id % 10 = 0")
    inputs = mb.task_inputs(g1, sample.sample_khop(g1, few, (3, 2)), model, st.partition(g1, 2), batch=few)
    got = mb.step(g1, inputs, few, model, params)
    keys = sorted(got.grads, key=str)
    for k in [keys[0], keys[len(keys) // 2]]:
        i = np.unravel_index(np.argmax(np.abs(got.grads[k])), got.grads[k].shape)
        losses = []
        for sign in (1, -1):
            moved = {n: v.copy() for n, v in params.items()}
            moved[k][i] += sign * 1e-5
            losses.append(mb.step(g1, inputs, few, model, moved).loss)
        assert got.grads[k][i] == pytest.approx((losses[0] - losses[1]) / 2e-5, rel=1e-3, abs=1e-8), k


def test_full_neighbourhoods_equal_the_layers(spark, g1, batch):
    """Without a fanout the blocks hold whole neighbourhoods, and the result is that of the full-graph layers."""
    model = models.RGCN(g1, 4, 2)
    got = table(mb.forward(g1, batch.select("batch_id", "id"), model, model.dyadic(), (None, None), st.partition(g1, 2))[0])
    want = {r["id"]: np.array(r["h"]) for r in layers.forward(g1, layers.rgcn(g1, 4, 2)).collect()}
    assert {i for _, i in got} == set(want) and all(np.allclose(v, want[i], atol=1e-9) for (_, i), v in got.items())


def test_users_own_aggregate(spark, g1, batch):
    """A gated maximum-free aggregate of a user's own, with the mean over relations: no gradient is written by hand."""

    def gated(p, layer, relation, h_src, x_dst, e):
        x = tape.matmul(h_src, p["w", layer, relation])
        return tape.segment_mean(tape.mul(tape.gather(x, e.src), tape.leaky(tape.gather(x, e.src), 0.5)), e.dst, e.n)

    shapes = {("w", k, r.name): (g1.types[r.src].dim if k == 1 else 6, 6) for r in g1.relations for k in (1, 2)}
    model = models.HeteroModel(gated, shapes, hidden=6, layers=2, cross="mean")
    params = model.initial(5)
    a, b = (table(mb.forward(g1, batch.select("batch_id", "id"), model, params, (4, 3), x)[0]) for x in (None, st.partition(g1, 2)))
    assert all(np.allclose(a[k], b[k], atol=1e-9) for k in a)


def test_executed_fetches_equal_the_byte_model(spark, batch):
    g = small_graph(spark, SF, catalog.G5_BASE)
    part = parts.random_nodes(g, 2)
    keyed = measures.keyed_by_worker(batch.select("batch_id", "id"), part, "order", 2)
    hops = sample.sample_khop(g, keyed, (4, 3))
    model = models.RGCN(g, 4, 2)
    cache = g.long_nodes().where("type = 'part' and id % 2 = 0")
    plain, cached = (mb.task_inputs(g, hops, model, node_part=part, cache=c) for c in (None, cache))
    want = {r["type"]: r["n_remote"] for r in measures.feature_bytes(hops[-1], part, g, 2).collect()}
    got = {r["type"]: r for r in mb.fetched(plain).collect()}
    assert {t: r["remote"] for t, r in got.items() if r["remote"]} == want and all(r["cache"] == 0 for r in got.values())
    less = {r["type"]: r for r in mb.fetched(cached).collect()}
    assert less["part"]["cache"] > 0 and less["part"]["cache"] + less["part"]["remote"] == got["part"]["remote"]
    params = model.initial(0)
    a, b = (table(mb.embeddings(mb.partials(x, g, model, params), keyed, model)) for x in (plain, cached))
    assert all(np.allclose(a[k], b[k]) for k in a)


def test_learnable_table(spark, g1):
    t = mb.LearnableTable(g1, "part")
    start = {r["id"]: r["w"] for r in t.read().collect()}
    grads = spark.createDataFrame([(3, [1.0, 0.0, -1.0, 2.0]), (5, [0.0, 0.0, 0.0, 1.0])], "id long, g array<double>")
    t.apply(grads)
    t.apply(grads.where("id = 3"))
    now = {r["id"]: r for r in t.read().collect()}
    assert {i for i in start if list(start[i]) != list(now[i]["w"])} == {3, 5}
    assert now[3]["w"][0] == pytest.approx(start[3][0] - 0.02, abs=1e-6) and now[5]["w"][3] == pytest.approx(start[5][3] - 0.01, abs=1e-6)
    t.compact()
    assert {r["id"]: list(r["w"]) for r in t.read().collect()} == {i: list(r["w"]) for i, r in now.items()} and t.versions == ["upto=2"]


def test_training_lowers_the_loss_alike(spark):
    g = small_graph(spark, SF, catalog.G5_BASE)
    g = type(g)(g.spark, g.types, g.nodes, g.edges, g.target, g.labels.withColumn("label", F.col("label") % 2), g.name)
    batch = order_batches(spark, SF, 512).join(g.labels, "id").select("batch_id", "id", "label")
    model, curves = models.RGAT(g, 8, 2), []
    for plan in (None, st.partition(g, 2)):
        params = model.initial(2, seed=1)
        curves.append([(s.loss, s.accuracy) for s in mb.train(g, model, params, batch, (4, 3), steps=4, per_step=3, plan=plan, lr=0.05, learn_rows=True)])
    assert np.allclose(curves[0], curves[1], atol=1e-8) and curves[0][-1][0] < curves[0][0][0]


def test_crossing_counts_are_those_of_the_pass(spark, monkeypatch):
    """crossing_partials: counts without the pass are the rows that its tasks write, and the query writes no task inputs."""
    from relgraph import workloads

    g = catalog.g5(spark, SF)
    model, batch, plan = models.RGCN(g, 4, 2), order_batches(spark, SF, 64).localCheckpoint(), st.partition(g, 2)
    for fanouts in ((1, 1), (5, 5)):
        states = mb.forward(g, batch, model, model.dyadic(), fanouts, plan)[1]
        want = {r["part_id"]: r["count"] for r in mb.crossing(states, 2).groupBy("part_id").count().collect()}
        assert {r["part_id"]: r["shipped"] for r in mb.crossing_counts(g, batch, plan, 2).collect()} == want and want
    monkeypatch.setattr(mb, "task_inputs", None)
    assert workloads.crossing_partials(spark, SF).count() == 2
