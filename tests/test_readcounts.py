"""Counts from packed blocks against the rows they stand for."""

import hashlib
from collections import Counter

import numpy as np
from pyspark.sql import functions as F

from relgraph import catalog, readcounts, sample
from relgraph.queries.methods import order_batches

SF = "/root/testdata/sf0.001"


def test_visits_are_those_of_the_trace(spark):
    g = catalog.g1(spark, SF)
    batch = order_batches(spark, SF, 64).withColumn("batch_id", F.col("batch_id") + (1 << 16) - 5)  # over what 16 bits hold
    want = Counter((r["type"], r["id"]) for r in sample.presample_trace(g, batch, (3, 4)).collect())
    got = readcounts.visits(g, batch, (3, 4)).collect()
    assert {(r["type"], r["id"]): r["visits"] for r in got} == want and len(got) == len(want)


def test_edges_travel_in_blocks(spark):
    """The cache queries' profile ships no row for each edge."""
    g = catalog.g1(spark, SF)
    visits = sample.presample(g, order_batches(spark, SF))
    plan = visits._jdf.queryExecution().optimizedPlan().toString()
    assert "_key" not in plan and "RepartitionByExpression" in plan and "Join" not in plan  # draws and sets meet inside tasks


def test_draws_are_in_md5_order():
    rng = np.random.default_rng(3)
    dst, src = rng.integers(-5, 5, 300), rng.integers(-(1 << 62), 1 << 62, 300)
    dst, src = readcounts._ordered(np.r_[dst, dst[:50]], np.r_[src, src[:50]], True)
    got = readcounts._drawn(dst, src, 7, b"0|1|2|a>b|")
    want = set()
    for d in set(dst.tolist()):
        near = [s for x, s in zip(dst.tolist(), src.tolist()) if x == d]
        assert len(near) == len(set(near))
        want |= {(d, s) for s in sorted(near, key=lambda s: (hashlib.md5(f"0|1|2|a>b|{d}|{s}".encode()).hexdigest(), s))[:7]}
    assert set(zip(*(x.tolist() for x in got))) == want and len(got[0]) == len(want)


def test_large_buckets_are_cut_as_they_come(monkeypatch):
    """A bucket with more edges and reads than a task holds gives what a small one does."""
    import pyarrow as pa

    rng = np.random.default_rng(5)
    edges = np.unique(rng.integers(0, 40, (900, 2)), axis=0)
    edges = np.r_[edges, edges[:200]]
    rng.shuffle(edges)
    sets = [(int(i), int(b)) for i in range(40) for b in rng.integers(0, 70_000, 3)]

    def run():
        frame = pa.RecordBatch.from_arrays([pa.array([i for i, _ in sets]), pa.array([b for _, b in sets])], ["id", "batch_id"])
        pairs = [pa.RecordBatch.from_arrays([pa.array(e[:, 0]), pa.array(e[:, 1])], ["src", "dst"]) for e in np.array_split(edges, 9)]
        blocks = [*readcounts.edge_blocks([(0, 0, False)], 1)(iter(pairs)), *readcounts.target_blocks(0, 1)(iter([frame]))]
        sent = list(readcounts.expand([("a>a", 0, 0, True)], 6, 0, 0, 1, 1)(iter(blocks)))
        united = list(readcounts.unite(1)(iter(sent)))
        return [{i: n for f in readcounts.count(3)(iter(x)) for i, n in zip(f["id"].to_pylist(), f["n"].to_pylist())} for x in (sent, united, list(readcounts.rebucket(1)(iter(united))))]

    large = run()
    monkeypatch.setattr(readcounts, "FILL", 13)
    monkeypatch.setattr(readcounts, "CHUNK", 11)
    assert run() == large and large[0] == large[1] == large[2]
    want: dict[int, set] = {}
    for d in range(40):
        near = sorted({int(s) for s, x in edges if x == d}, key=lambda s: hashlib.md5(f"0|0|1|a>a|{d}|{s}".encode()).hexdigest())[:6]
        for s in near:
            want.setdefault(s, set()).update(b for i, b in sets if i == d)
    assert {i: sum(n) for i, n in large[0].items()} == {i: len(b) for i, b in want.items()}


def test_buckets_follow_the_reads():
    assert readcounts.bucket_count(0) == 16 and readcounts.bucket_count(2_000_000_000) > 400


def test_reads_of_tasks_are_counted(spark):
    """fetch_first_reads and its cached form count the rows that the tables of task inputs hold."""
    from relgraph.exec import minibatch as mb
    from relgraph.exec import models
    from relgraph.metrics import measures
    from relgraph.partition import nodes

    g, p, batch = catalog.g5(spark, SF), 2, order_batches(spark, SF, 256)
    part = nodes.random_nodes(g, p).localCheckpoint()
    keyed = measures.keyed_by_worker(batch, part, "order", p).localCheckpoint()
    held = g.long_nodes().where("id % 3 = 0").select("type", "id")
    hops = sample.sample_khop(g, keyed, (3, 4), store=True)
    counts = readcounts.read_counts(g, keyed, (3, 4), mod=p, last_only=True)
    for cache in (None, held):
        want = mb.fetched(mb.task_inputs(g, hops, models.RGCN(g, 8, 2), node_part=part, cache=cache)).collect()
        assert sorted(map(tuple, readcounts.split_counts(counts, g, part, cache).collect())) == sorted(map(tuple, want))


def test_devices_read_their_own_targets(spark):
    """cache_hit_split: a number for each batch and device gives the reads by device."""
    g = catalog.g1(spark, SF)
    devices = sample.split_even(order_batches(spark, SF, 256), 4).localCheckpoint()
    hop = sample.sample_khop(g, devices.select("batch_id", "id"), [3], keep=False)[0].join(devices.withColumnRenamed("id", "dst"), ["batch_id", "dst"])
    want = Counter((r["src_type"], r["src"], r["device"]) for r in hop.select("batch_id", "src_type", "src", "device").distinct().collect())
    counts = readcounts.read_counts(g, devices.select((F.col("batch_id") * 4 + F.col("device")).alias("batch_id"), "id"), [3], mod=4, last_only=True)
    got = {(r["type"], r["id"], k): n for r in counts.select(readcounts.type_name(g).alias("type"), "id", "n").collect() for k, n in enumerate(r["n"]) if n}
    assert got == want


def test_a_table_is_read_once_for_all_its_relations(spark):
    """The lines give the edges of two relations, and their reverses, in one scan; targets are hashed once."""
    g = catalog.g1(spark, SF)
    names = ["part>order", "supplier>order", "order>part", "order>supplier"]
    live = [g.relation(n) for n in names]
    frames = readcounts._all_blocks(g, live, 3)
    assert len(frames) == 1
    got: dict[int, set] = {}
    for r in frames[0].collect():
        ends = np.frombuffer(bytes(r["data"]), np.uint32 if r["width"] == 4 else np.int64).reshape(2, -1)
        assert (readcounts._buckets(ends[0], readcounts.codes(g)[live[-1 - r["kind"]].dst], 3) == r["bucket"]).all()
        got.setdefault(-1 - r["kind"], set()).update(zip(ends[1].tolist(), ends[0].tolist()))
    assert got == {i: {(r["src"], r["dst"]) for r in g.edges[rel].collect()} for i, rel in enumerate(live)}
    alone = readcounts._all_blocks(g, [g.relation("order>part")], 1)[0].first()
    ends = np.frombuffer(bytes(alone["data"]), np.uint32).reshape(2, -1)
    assert set(zip(ends[1].tolist(), ends[0].tolist())) == got[2]
    assert "md5" not in order_batches(spark, SF)._jdf.queryExecution().optimizedPlan().toString()


def test_digests_of_pairs():
    from relgraph.functions.digests import pair_digests

    rng = np.random.default_rng(7)
    first = np.r_[rng.integers(0, 10**9, 500), [0, 9, 10, 99, -5, 2**63 - 1, -(2**63)], 10 ** np.arange(18)]
    second = np.r_[rng.integers(0, 100, 500), [0, 1, -1, 2**62, 5, 6, 7], 10 ** np.arange(18) - 1]
    for prefix in (b"0|0|2|order>supplier|", b"", b"x" * 40):  # the last leaves one block
        high, low = pair_digests(prefix, first, second)
        want = [hashlib.md5(prefix + b"%d|%d" % p).digest() for p in zip(first.tolist(), second.tolist())]
        assert [int(h).to_bytes(8, "big") + int(x).to_bytes(8, "big") for h, x in zip(high, low)] == want


def test_one_pass_gives_reads_and_visits(spark, monkeypatch):
    """fetch_first_reads_cached: batches split by worker give the profile of the whole batches too, and the query samples once."""
    from relgraph import workloads
    from relgraph.metrics import measures
    from relgraph.partition import nodes

    g, p = catalog.g1(spark, SF), 2
    batch = order_batches(spark, SF, 64)
    keyed = measures.keyed_by_worker(batch, nodes.random_nodes(g, p), "order", p).localCheckpoint()
    rows = readcounts.reads_and_visits(g, keyed, (3, 4), p).collect()
    reads = readcounts.read_counts(g, keyed, (3, 4), mod=p, last_only=True).collect()
    assert {(r["code"], r["id"]): r["n"] for r in rows if any(r["n"])} == {(r["code"], r["id"]): r["n"] for r in reads}
    want = Counter((r["type"], r["id"]) for r in sample.presample_trace(g, batch, (3, 4)).collect())
    names = sorted(g.types)
    assert {(names[r["code"]], r["id"]): r["visits"] for r in rows} == want and len(rows) == len(want)
    hops, expand = [], readcounts.expand
    monkeypatch.setattr(readcounts, "expand", lambda *a: hops.append(a[4]) or expand(*a))
    workloads.fetch_first_reads_cached(spark, SF)
    assert hops == [1, 2]


def test_sets_travel_as_distances():
    """A set is a byte for each number where its numbers are near, and comes back as it was, with numbers far apart and wide ones too."""
    rng = np.random.default_rng(9)
    for top, step in ((60_000, 90), (200_000, 120), (3_000_000_000, 2_000_000)):
        sets = [np.cumsum(rng.integers(1, step, rng.integers(1, 400))) % top for _ in range(50)]
        sets = [np.unique(np.r_[x, rng.integers(0, top)]) for x in sets]
        counts = np.array([len(x) for x in sets])
        ids, pick = np.arange(50) * 7 - 9, rng.integers(0, 50, 120)
        blocks = list(readcounts._messages(2, ids[pick], (np.cumsum(counts) - counts)[pick], counts[pick], np.concatenate(sets).astype(np.uint32), 5))
        got, size = Counter(), 0
        for b in blocks:
            for kind, m, width, data in readcounts._rows([b]):
                assert kind == 2 and (width == readcounts.GAPS) == (step < 1000)
                size += len(data) - 12 * m
                nodes, n, numbers = readcounts._set_of(m, width, data)
                for i, x in zip(nodes.tolist(), np.split(numbers, np.cumsum(n)[:-1])):
                    got[i, tuple(x.tolist())] += 1
        assert got == Counter((int(ids[k]), tuple(sets[k].tolist())) for k in pick)
        assert step > 1000 or size < 1.3 * counts[pick].sum()


def test_fanouts_share_their_hops(spark, monkeypatch):
    """fanout_nodes: draws and sets meet inside tasks, and a run that begins like a longer one takes its hops from there."""
    from relgraph import workloads

    hops, expand = [], readcounts.expand
    monkeypatch.setattr(readcounts, "expand", lambda *a: hops.append((a[1], a[4])) or expand(*a))
    rows = workloads.fanout_nodes(spark, SF).collect()
    assert hops == [(25, 1), (20, 2), (20, 3), (30, 1), (25, 2)] and [r["fanouts"] for r in rows] == ["25-20", "30-25", "25-20-20"]
    assert spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled", "false") == "false"


def test_communication_is_that_of_rows(spark):
    """The communication tables: nodes asked for, edges returned, remote reads by type and partials sent, from packed blocks."""
    from relgraph import batchsets, metagraph, workloads
    from relgraph.metrics import measures
    from relgraph.partition import nodes, schema_tree

    g, p, fanouts, batch = catalog.g5(spark, SF), 2, (3, 4), order_batches(spark, SF, 256).localCheckpoint()
    part = nodes.random_nodes(g, p).localCheckpoint()
    keyed, kept = measures.keyed_by_worker(batch, part, "order", p).localCheckpoint(), {}
    hops = sample.sample_khop(g, keyed, fanouts, store=True)
    want = {r["hop"]: r["bytes"] for r in measures.sample_bytes(hops, part, p).collect()}
    assert {h: batchsets.asked_sum(readcounts.asked(g, keyed, fanouts, h, p, kept), part, g, 8, 16).first()["bytes"] for h in (1, 2)} == want
    for t, n in measures.feature_bytes(hops[-1], part, g, p).select("type", "n_remote").collect():
        reads = readcounts.read_counts(g, keyed, fanouts, mod=p, last_only=True, kept=kept, sources=(t,))
        assert batchsets.remote_of(reads, part, g).agg(F.sum("n_remote")).first()[0] == n
    owned = batch.select((F.col("batch_id") * p + sample.designated_worker(F.col("batch_id"), p)).alias("batch_id"), "id")
    owners, kept = schema_tree.relation_partition(metagraph.measure(g), p), {}
    want = workloads.plain_messages(g, sample.sample_khop(g, batch, fanouts, store=True), p).count()
    assert sum(readcounts.sent_partials(g, owned, fanouts, h, owners, p, kept) for h in (1, 2)) == want


def test_lines_of_many_relations_are_read_without_dropping_repeats(spark):
    g = catalog.g2(spark, SF)
    lines = [r for r in g.relations if r in g.scans]
    assert len(lines) == 36 and all(r in g.repeated for r in lines)
    for r in lines[:2]:
        table, src, dst = g.scans[r]
        assert {tuple(x) for x in table.select(src, dst).collect()} == {tuple(x) for x in g.edges[r].collect()}
