"""Queries that once read no table, and predictions where values tie."""

import os
import sys
from dataclasses import replace

import pytest

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
from compare import connection, differences  # noqa: E402

import __spark_entry__ as entry  # noqa: E402
from relgraph import catalog, metagraph  # noqa: E402
from relgraph.queries.training import predicted  # noqa: E402

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["miss_penalty", "penalty_by_kind", "public_schema_walkthrough", "sql_recursive", "submetatrees"])
def test_counts_are_those_of_the_tables(spark, name):
    assert differences(spark, connection(SF), name, entry.queries()[name], entry.oracle_sql()[name], SF) is None


def test_relations_without_edges_are_not_in_the_metatree(spark):
    g = catalog.commerce(spark, SF)
    gone = g.relation("order>order")
    less = replace(g, edges=g.edges | {gone: g.edges[gone].where("false")})
    got = {r["relation"] for r in metagraph.metatree_frame(less, "order", 2).collect()}
    assert got == {r["relation"] for r in metagraph.metatree_frame(g, "order", 2).collect()} - {"order>order"}


def test_last_bit_of_a_sum_does_not_decide_a_tie(spark):
    rows = [([0.006835937499999998, 0.006835937500000001, 0.0],), ([0.006835937500000001, 0.006835937499999998, 0.0],), ([0.0068359375, 0.0068359395, 0.0],)]
    assert [r[0] for r in spark.createDataFrame(rows, "h array<double>").select(predicted("h")).collect()] == [0, 0, 1]
