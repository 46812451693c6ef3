"""The cache's contents are chosen in few passes over the visits."""

from pyspark.sql import functions as F

from relgraph.cache import policy


def test_contents_are_kept(spark):
    """cache_content, miss_cost_hotness: what reads the contents scans them, and not the visits again."""
    visits = spark.range(5000).select(F.when(F.col("id") % 3 == 0, "a").otherwise("b").alias("type"), "id", (F.col("id") % 17).alias("visits"))
    types = spark.createDataFrame([("a", 100, 2.0, False), ("b", 20, 1.0, False)], "type string, row_bytes long, penalty double, learnable boolean")
    for hotness in (False, True):
        allocation = policy.allocate_cache(visits, types, 20_000, hotness)
        assert sorted(policy.allocate_cache(policy.visit_levels(visits), types, 20_000, hotness).collect()) == sorted(allocation.collect())
        rows = {r["type"]: r["rows"] for r in allocation.collect()}
        want = {(t, i) for t, n in rows.items() for _, i in sorted((-r["visits"], r["id"]) for r in visits.where(F.col("type") == t).collect())[:n]}
        held = policy.fill_by_budget(visits, types, 20_000, hotness)
        plan = held._jdf.queryExecution().optimizedPlan().toString()
        assert "Join" not in plan and "Range" not in plan and "Window" not in plan
        assert {tuple(r) for r in held.collect()} == want and held.count() == len(want) and policy.fill_cache(visits, allocation).exceptAll(held).isEmpty()
        cost = {r["type"]: r["cost"] for r in policy.miss_cost(visits, held, types).collect()}
        each = {"a": 200.0, "b": 20.0}
        assert cost == {t: sum(r["visits"] for r in visits.collect() if r["type"] == t and (t, r["id"]) not in want) * each[t] for t in "ab"}
