"""Sets of batches against the rows they stand for."""

from collections import Counter

import numpy as np
import pyarrow as pa

from relgraph import batchsets as bs
from relgraph import catalog, sample
from relgraph.metrics import measures
from relgraph.partition import nodes
from relgraph.queries.methods import order_batches

SF = "/root/testdata/sf0.001"


def test_visits_are_those_of_the_trace(spark):
    g = catalog.g1(spark, SF)
    batch = order_batches(spark, SF, 64).withColumn("batch_id", sample.F.col("batch_id") + bs.BLOCK - 5)  # over the edge of a block
    want = Counter((r["type"], r["id"]) for r in sample.presample_trace(g, batch, (3, 4)).collect())
    got = {(r["type"], r["id"]): r["visits"] for r in sample.presample(g, batch, (3, 4)).collect()}
    assert got == want


def test_no_row_for_each_read_is_shuffled(spark):
    """A node in every batch is one row for each of its edges and blocks, not one for each batch."""
    g = catalog.g1(spark, SF)
    rows = bs.levels(g, order_batches(spark, SF, 16), (25, 20))[-1]
    assert rows.count() * 2 < sample.sample_khop(g, order_batches(spark, SF, 16), (25, 20), keep=False)[-1].count()


def test_a_node_goes_on_over_frames_and_slices(monkeypatch):
    monkeypatch.setattr(bs, "SLICE", 7)
    rng = np.random.default_rng(1)
    rows = []
    for i in sorted(rng.integers(0, 4, 60).tolist()):
        rows.append((i, i % 2, int(rng.integers(3)), np.unique(rng.integers(0, 40, 5))))
    frames = []
    for at in range(0, 60, 11):
        part = rows[at : at + 11]
        ends = np.cumsum([len(r[3]) for r in part])
        frames.append(pa.RecordBatch.from_arrays([pa.array([r[1] for r in part], pa.int32()), pa.array([r[0] for r in part], pa.int64()), pa.array([r[2] for r in part], pa.int32()), bs.packed(ends, np.concatenate([r[3] for r in part]))], ["code", "id", "block", "reads"]))
    want: dict[int, set] = {}
    for i, _, block, values in rows:
        want.setdefault(i, set()).update((block * bs.BLOCK + values).tolist())
    counts = {i: n for b in bs._merge(iter(frames), 3) for i, n in zip(b["id"].to_pylist(), b["n"].to_pylist())}
    assert counts == {i: [sum(v % 3 == k for v in vs) for k in range(3)] for i, vs in want.items()}
    sets: dict[int, list] = {}
    for b in bs._merge(iter(frames), None):
        ends, numbers = bs.unpacked(b["reads"])
        for i, block, x, y in zip(b["id"].to_pylist(), b["block"].to_pylist(), np.r_[0, ends[:-1]], ends):
            sets.setdefault(i, []).extend((block * bs.BLOCK + numbers[x:y]).tolist())
    assert {i: sorted(vs) for i, vs in want.items()} == sets


def test_bytes_of_sets_are_those_of_rows(spark):
    g, p = catalog.g5(spark, SF), 2
    batch, part = order_batches(spark, SF, 256), nodes.random_nodes(g, 2)
    keyed = measures.keyed_by_worker(batch, part, "order", p)
    hops, reads = sample.sample_khop(g, keyed, (3, 4), keep=False), bs.levels(g, keyed, (3, 4))
    want = {r["hop"]: r["bytes"] for r in measures.sample_bytes(hops, part, p).collect()}
    assert {r["hop"]: r["bytes"] for r in bs.asked_bytes(g, reads, part, (3, 4), p, 8, 16).collect()} == want
    edges, inputs = hops[-1].count(), hops[-1].select("batch_id", "src_type", "src").distinct().count()
    assert tuple(bs.last_hop(g, keyed, (3, 4)).first()) == (edges, inputs)
