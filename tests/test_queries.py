"""A sample of registered queries against their oracle SQL; ``python tests/compare.py`` runs all of them."""

import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
from compare import connection, differences  # noqa: E402

import __spark_entry__ as entry  # noqa: E402

SF = "/root/testdata/sf0.001"
NAMES = (
    "graph_stats metagraph metapath_pairs agg_mean combine_max rgcn_forward_2 rfe_forward sample_1hop visit_counts metatree_k3 lpt_assignment partition_stats_k3 multi_target_super_root cut_edges boundary_nodes "
    "contiguous_ids comm_sample comm_partial storage_stp_k3 cache_content cache_hit_rate join_asof_order join_interval_events agg_cube win_rank_family set_except_all fn_date fn_json_variant sql_pipe "
    "source_relation_slices stream_tumbling stream_stateful_hotness udf_arrow udf_cogroup corpus_contains corpus_near_copies adam_step fetch_first_reads crossing_partials component_ablation scale_out_messages storage_table exact_assignment_bound"
).split()


@pytest.fixture(scope="module")
def con():
    return connection(SF)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_oracle(spark, con, name):
    assert differences(spark, con, name, entry.queries()[name], entry.oracle_sql()[name], SF) is None


def test_entry(spark):
    assert entry.entry(spark).limit(1).count() == 1


def test_every_name_of_an_oracle_is_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
