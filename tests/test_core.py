"""Worked examples, brute force and invariants of the methods."""

import itertools
import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from relgraph import catalog, layers, metagraph, sample
from relgraph.cache import policy
from relgraph.exec import relation_first
from relgraph.exec import train as tr
from relgraph.functions.vectors import type_code
from relgraph.graph import HeteroGraph, NodeType, Relation
from relgraph.metrics import measures
from relgraph.partition import nodes as parts
from relgraph.partition import schema_tree as st
from relgraph.queries.methods import catalog_public_schema, order_batches, small_graph
from relgraph.sources.folders import ensure_checkpoint_dir

SF = "/root/testdata/sf0.001"
EDGES = {"A>T": [(0, 0), (0, 1), (1, 2)], "B>T": [(0, 0), (1, 0), (2, 1), (2, 3)], "T>T": [(0, 1), (1, 2), (2, 3)]}
FEATS = {"T": [1.0, 2.0, 3.0, 4.0], "A": [1.0, 3.0], "B": [2.0, 4.0, 10.0]}


@pytest.fixture(scope="module")
def toy(spark):
    nodes = {t: spark.createDataFrame([(i, [x]) for i, x in enumerate(v)], "id long, feat array<double>") for t, v in FEATS.items()}
    edges = {Relation(*n.split(">")): spark.createDataFrame(e, "src long, dst long") for n, e in EDGES.items()}
    return HeteroGraph(spark, {t: NodeType(t, 1) for t in FEATS}, nodes, edges, "T", name="toy").with_reverses()


def rows(frame):
    return {r["id"]: [round(x, 9) for x in r["h"]] for r in frame.collect()}


def identity(graph, layers_=1):
    return layers.Model("rgcn", 1, layers_, {(k, r.name): np.eye(1) for r in graph.relations for k in range(1, layers_ + 1)})


def test_toy_partition(toy):
    p = st.partition(toy, 2)
    assert p.weights == {"A>T": 12, "B>T": 15, "T>T": 19}
    assert sorted(p.loads) == [19, 27]
    assert sorted((r, e) for _, r, _, e in p.stats()) == [(3, 10), (4, 14)]
    assert set(p.shared) == {"A>T", "B>T"}


def test_toy_forward_and_messages(toy):
    want = {0: [4.0], 1: [12.0], 2: [5.0], 3: [13.0]}
    assert rows(layers.forward(toy, identity(toy))) == want
    got, sent = relation_first.forward(toy, st.partition(toy, 2), identity(toy))
    assert rows(got) == want
    by_part = {}
    for r in sent.collect():
        by_part.setdefault(r["part_id"], set()).add(r["dst"])
    assert sorted(map(len, by_part.values())) == [3, 4]


def test_toy_boundary(toy):
    base = toy.only([r for r in toy.relations if not r.reversed])
    part = toy.long_nodes().select("type", "id", F.pmod("id", F.lit(2)).cast("int").alias("part"))
    assert measures.cut_edges(base, part).agg(F.sum("n_cut")).first()[0] == 8
    assert {r["part"]: r["n_boundary"] for r in measures.boundary_nodes(base, part).collect()} == {0: 4, 1: 4}


def test_matching_reaches_the_bound(spark):
    n = spark.createDataFrame([(0, [1.0]), (1, [1.0])], "id long, feat array<double>")
    g = HeteroGraph(spark, {"A": NodeType("A", 1), "T": NodeType("T", 1)}, {"A": n, "T": n}, {Relation("A", "T"): spark.createDataFrame([(0, 0), (1, 1)], "src long, dst long")}, "T")
    part = g.long_nodes().select("type", "id", F.when(F.col("type") == "A", 0).otherwise(1).alias("part"))
    assert measures.cut_edges(g, part).first()["n_cut"] == 2
    assert {r["n_boundary"] for r in measures.boundary_nodes(g, part).collect()} == {2}


def test_public_walkthrough():
    p = st.plan(catalog_public_schema(), "paper", 2, 2)
    assert {t: round(w / 1e6) for t, w in p.weights.items()} == {"author>paper": 17, "field>paper": 16, "paper>paper": 27}
    assert sorted((r, e) for _, r, _, e in p.stats()) == [(3, 25_483_280), (5, 30_345_474)]


def test_commerce_answers(spark):
    p = st.partition(catalog.commerce(spark, "/root/testdata/sf0.01"), 2)
    assert p.weights == {"customer>order": 68_025, "order>order": 165_830, "part>order": 188_721, "supplier>order": 186_526}
    assert p.loads == [256_746, 352_356] and [(r, e) for _, r, _, e in p.stats()] == [(7, 213_121), (7, 257_846)]


def test_g2_has_64_relations(spark):
    g = catalog.g2(spark, SF)
    assert len(g.edges) == 64 and len(g.types) == 8
    with pytest.raises(ValueError, match="featureless"):
        parts.typewise_random(g, 2)


@pytest.mark.parametrize("p", [1, 2, 3, 4, 5])
def test_greedy_is_within_its_bound(p):
    rng = np.random.default_rng(p)
    for _ in range(8):
        w = {f"r{i}": int(x) for i, x in enumerate(rng.integers(1, 100, 7))}
        greedy, best = (st.max_load(w, f(w, p), p) for f in (st.lpt_assign, st.exact_assign))
        assert best <= greedy <= (4 / 3 - 1 / (3 * p)) * best + 1e-9


def test_hybrid_plan():
    slots = st.hybrid_plan({"a": 30, "b": 10}, 4)
    assert [s.part for s in slots] == [0, 1, 2, 3] and sum(s.trees == ("a",) for s in slots) in (2, 3)
    assert {t for s in st.hybrid_plan({"a": 1, "b": 2, "c": 3}, 2) for t in s.trees} == {"a", "b", "c"}


@pytest.mark.parametrize("p", [1, 2, 3, 4])
def test_relation_first_equals_fetch_first(spark, p):
    g = small_graph(spark, SF, catalog.G1_BASE)
    model = layers.rgcn(g, 4, 2)
    plain = layers.forward(g, model)
    assert measures.max_abs_diff(plain, relation_first.forward(g, st.partition(g, p), model)[0]).first()["diff"] == 0
    if p == 2:
        owner = st.relation_partition(metagraph.measure(g), p, "random")
        assert measures.max_abs_diff(plain, relation_first.forward_all_layers(g, owner, model)[0]).first()["diff"] == 0


@pytest.mark.parametrize("scope", ["per_relation", "cross_relation"])
def test_hgt_equals_brute_force(toy, scope):
    model = layers.hgt(toy, 2, 1, scope)
    got = rows(layers.forward(toy, model))
    incoming = [r for r in toy.relations if r.dst == "T"]
    for v in range(4):
        q = np.array([FEATS["T"][v]]) @ model.params[1, "q", "T"]
        total, pool = np.zeros(2), []
        for r in incoming:
            pairs = []
            for s, d in EDGES[r.name]:
                if d == v:
                    x = np.array([FEATS[r.src][s]])
                    e = (x @ model.params[1, "k", r.src] @ model.params[1, "att", r.name]) @ q / math.sqrt(2)
                    pairs.append((e, x @ model.params[1, "v", r.src] @ model.params[1, "msg", r.name]))
            pool += pairs
            if pairs and scope == "per_relation":
                w = np.exp([e for e, _ in pairs])
                total = total + (w[:, None] * np.array([y for _, y in pairs])).sum(0) / w.sum()
        if scope == "cross_relation" and pool:
            w = np.exp([e for e, _ in pool])
            total = (w[:, None] * np.array([y for _, y in pool])).sum(0) / w.sum()
        assert np.allclose(got[v], np.maximum(total, 0), atol=1e-8)


def test_samples_are_bounded_neighbours_and_stable(spark):
    g = small_graph(spark, SF, catalog.G1_BASE)
    batch = order_batches(spark, SF, 256)
    hop = sample.sample_khop(g, batch, [3], seed=5)[0].cache()
    assert hop.groupBy("batch_id", "relation", "dst").count().agg(F.max("count")).first()[0] <= 3
    assert hop.join(g.long_edges(), ["relation", "src", "dst"], "left_anti").count() == 0
    again = sample.sample_khop(g, batch.repartition(3), [3], seed=5)[0]
    assert hop.exceptAll(again).count() == 0 and sample.sample_khop(g, batch, [3], seed=6)[0].exceptAll(hop).count() > 0


def test_cache_toy(spark):
    visits = spark.createDataFrame([("a", i, 10) for i in range(10)] + [("b", i, 3) for i in range(100)], "type string, id long, visits long")
    types = spark.createDataFrame([("a", 100, 2.0, False), ("b", 20, 1.0, False)], "type string, row_bytes long, penalty double, learnable boolean")
    got = {r["type"]: (r["bytes"], r["rows"]) for r in policy.allocate_cache(visits, types, 1000).collect()}
    assert got == {"a": (400, 4), "b": (600, 30)}
    hot = policy.allocate_cache(visits, types, 1000, hotness_only=True)
    assert {r["type"]: (r["bytes"], r["rows"]) for r in hot.collect()} == {"a": (250, 2), "b": (750, 37)}
    held = policy.fill_cache(visits, hot).collect()
    assert {(r["type"], r["id"]) for r in held} == {("a", i) for i in range(2)} | {("b", i) for i in range(37)}


def test_equal_widths_make_penalty_irrelevant():
    same = {n: NodeType(n, 8) for n in "abc"}
    assert len(set(policy.miss_penalty(same).values())) == 1
    wide = policy.miss_penalty({"small": NodeType("small", 4), "large": NodeType("large", 400), "learn": NodeType("learn", 400, True)})
    assert wide["small"] > wide["large"] and wide["learn"] > wide["large"]
    assert policy.measured_penalty([(10, 1.0), (20, 2.0), (30, 3.0)], 50, False) == pytest.approx(0.1 / 50)


def test_lru_against_replay(spark):
    rng = np.random.default_rng(0)
    trace = [(int(p), s, "t", int(i)) for s, (p, i) in enumerate(zip(rng.integers(0, 2, 400), rng.zipf(1.5, 400) % 30, strict=True))]
    got = {r["part"]: (r["reads"], r["hits"]) for r in policy.simulate_lru(spark.createDataFrame(trace, "part int, step long, type string, id long"), 5).collect()}
    for p in (0, 1):
        held, hits, n = [], 0, 0
        for part, _, _, i in trace:
            if part == p:
                n += 1
                hits += i in held
                held = ([x for x in held if x != i] + [i])[-5:]
        assert got[p] == (n, hits)


def test_mincut_is_balanced_and_better_than_random(spark):
    ensure_checkpoint_dir(spark)
    g = small_graph(spark, SF, catalog.G5_BASE)
    cut = lambda part: measures.cut_edges(g, part).agg(F.sum("n_cut")).first()[0]
    part = parts.mincut_nodes(g, 2, rounds=2).cache()
    sizes = [r["count"] for r in part.groupBy("part").count().collect()]
    assert sum(sizes) == g.long_nodes().count() and max(sizes) <= 0.62 * sum(sizes)
    assert cut(part) <= cut(parts.random_nodes(g, 2))


def test_feature_split_needs_one_width(spark):
    with pytest.raises(ValueError, match="one width"):
        parts.feature_split(catalog.g3(spark, SF), 2)


def test_worked_batch_bytes():
    assert (14_568 + 1_024) * 64 * 4 * 2 == 7_983_104 and 1_024 * 64 * 4 * 2 == 524_288
    assert measures.gradient_bytes(100, 1, 5) == 0 and measures.reduction(1.08, 33.76) == pytest.approx(0.968, abs=1e-4)


def test_aggregates_do_not_depend_on_order(toy):
    r = toy.relation("B>T")
    for kind in ("mean", "sum", "max", "gcn_norm"):
        a = layers.agg_relation(toy.edges[r], toy.initial("B"), 1, kind)
        b = layers.agg_relation(toy.edges[r].orderBy(F.desc("src")).repartition(3), toy.initial("B"), 1, kind)
        assert {x["dst"]: x["h"] for x in a.collect()} == {x["dst"]: x["h"] for x in b.collect()}


def test_two_ways_of_several_targets_cover_the_same(spark):
    g = catalog.commerce(spark, SF)
    cover = [{n for ns in st.partition(g, 2, targets=["order", "customer"], multi=m).relations.values() for n in ns} for m in ("forest", "super_root")]
    assert cover[0] == cover[1]


@pytest.fixture(scope="module")
def learnable_toy(spark, toy):
    types = {t: NodeType(t, 2, learnable=t != "T") if t != "T" else NodeType("T", 1) for t in FEATS}
    return HeteroGraph(spark, types, toy.nodes, toy.edges, "T", name="toy")


def test_gradients_are_finite_differences_and_parts_agree(spark, learnable_toy):
    g = learnable_toy
    batch = spark.createDataFrame([(0, 0), (1, 1), (2, 0), (3, 1)], "id long, label int")
    p = tr.initial_parameters(g, 2, 2, seed=3)
    one = tr.forward_backward(g, batch, p, 2, 2)
    two = tr.forward_backward(g, batch, p, 2, 2, st.partition(g, 2))
    assert one.loss == pytest.approx(two.loss, abs=1e-12)
    for k in one.grads:
        assert np.allclose(one.grads[k], two.grads[k], atol=1e-12)
    for t in one.row_grads:
        a, b = ({r["id"]: r["g"] for r in s.row_grads[t].collect()} for s in (one, two))
        assert a.keys() == b.keys() and all(np.allclose(a[i], b[i], atol=1e-12) for i in a)
    eps = 1e-5
    for key, at in itertools.islice([((2, "B>T"), (0, 1)), ((1, "T>B"), (0, 0)), ("head", (1, 0))], 3):
        w = p.head if key == "head" else p.w[key]
        values = []
        for sign in (1, -1):
            w[at] += sign * eps
            values.append(tr.forward_backward(g, batch, p, 2, 2).loss)
            w[at] -= sign * eps
        assert (values[0] - values[1]) / (2 * eps) == pytest.approx(one.grads[key][at], abs=1e-6)


def test_training_curves_coincide(spark, toy):
    ensure_checkpoint_dir(spark)
    batch = spark.createDataFrame([(0, 0), (1, 1), (2, 0), (3, 1)], "id long, label int")
    curves = []
    for plan in (None, st.partition(toy, 2)):
        p = tr.initial_parameters(toy, 2, 2, seed=1)
        curves.append([s.loss for s in tr.train(toy, p, [batch], 2, 2, epochs=3, plan=plan, lr=0.05)])
    assert np.allclose(*curves, atol=1e-10) and curves[0][-1] < curves[0][0]


def test_type_codes_differ():
    assert len({type_code(t) for t in catalog.KEYS}) == len(catalog.KEYS)


def test_multilevel_coarsens_stars_and_lone_vertices(spark):
    """Vertices that are nobody's heaviest neighbour merge too, so that growth on the driver always starts from few."""
    from relgraph.partition import nodes

    spark.sparkContext.setCheckpointDir("/tmp/relgraph-test-checkpoint")
    star = spark.range(1, 2001).selectExpr("id % 20 AS a", "id + 100 AS b")
    links = star.selectExpr("a AS u", "b AS v", "1L AS w").union(star.selectExpr("b AS u", "a AS v", "1L AS w"))
    sizes = links.select("u").distinct().union(spark.range(5000, 5500).toDF("u")).selectExpr("u", "1L AS size")
    to, _, coarse = nodes._coarsen(links, sizes)
    assert to.count() == sizes.count() == coarse.agg({"size": "sum"}).first()[0] and coarse.count() < 0.6 * sizes.count()
    assert nodes._coarsen(links, sizes, True)[2].count() < 0.6 * sizes.count()


def test_relation_first_runs_attention_models(toy):
    """Two layers of each attention model, relation-first over a plan and over single relations, equal the full-graph layers."""
    plan = st.partition(toy, 2)
    owner = st.relation_partition(metagraph.measure(toy), 2)
    for make in (layers.rgat, layers.hgt):
        model = make(toy, 2, 2)
        want = rows(layers.forward(toy, model))
        assert rows(relation_first.forward(toy, plan, model)[0]) == want
        assert rows(relation_first.forward_all_layers(toy, owner, model)[0]) == want


def test_cut_slices_merge_exactly(toy):
    e, h = toy.edges[toy.relation("B>T")], toy.initial("B")
    for kind in ("mean", "sum", "max"):
        a, b = ({r["dst"]: r["h"] for r in f.collect()} for f in (layers.agg_relation(e, h, 1, kind), layers.agg_cut(layers.vertex_cut(e, 3), h, 1, kind)))
        assert a == b


def test_prefetch_keeps_order_and_is_ahead():
    import threading
    import time

    began: list[int] = []
    lock = threading.Lock()

    def job(i):
        def run():
            with lock:
                began.append(i)
            time.sleep(0.01)
            return i

        return run

    seen = []
    for x in sample.prefetch((job(i) for i in range(6)), depth=2):
        time.sleep(0.03)
        seen.append((x, max(began)))
    assert [x for x, _ in seen] == list(range(6)) and all(ahead > x for x, ahead in seen[:-1])


def test_min_volume_beats_random(spark):
    """Two stars that share few leaves: the volume of the partition found is far below a random one's."""
    ensure_checkpoint_dir(spark)
    edges = spark.range(400).select((F.col("id") % 2).alias("src"), F.col("id").alias("dst"))
    g = HeteroGraph(spark, {"A": NodeType("A", 1, True), "T": NodeType("T", 1, True)}, {"A": spark.range(2), "T": spark.range(400)}, {Relation("A", "T"): edges}, "T", name="stars")
    found, chance = (measures.comm_volume(g, f(g, 2)).agg(F.sum("volume")).first()[0] or 0 for f in (parts.minvol_nodes, parts.random_nodes))
    assert found < 0.5 * chance
