"""Runs over the same samples draw them once."""

from pyspark.sql import functions as F

from relgraph import catalog
from relgraph.exec import minibatch as mb
from relgraph.exec import models
from relgraph.queries.methods import order_batches, small_graph

SF = "/root/testdata/sf0.001"


def test_runs_share_their_draws(spark, monkeypatch):
    g = small_graph(spark, SF, catalog.G5_BASE)
    batch = order_batches(spark, SF, 64).where("batch_id < 2").join(g.labels, "id").select("batch_id", "id", "label").localCheckpoint()
    model, calls, khop = models.RGCN(g, 4, 2), [], mb.sample_khop
    monkeypatch.setattr(mb, "sample_khop", lambda *a, **k: calls.append(1) or khop(*a, **k))
    run = lambda **k: [(s.loss, s.accuracy) for s in mb.train(g, model, model.initial(5, seed=1), batch, (2, 2), 2, 2, **k)]
    draws: dict = {}
    first = run(draws=draws)
    assert sorted(draws) == [0, 1] and len(calls) == 2
    again = run(draws=draws)
    assert len(calls) == 2 and [round(x, 9) for s in again for x in s] == [round(x, 9) for s in first for x in s]
