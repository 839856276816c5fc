"""Registered core queries beside their SQL, on the small tables."""

import pytest
from oracle import connect, difference

from dcspark.queries import ORACLES, QUERIES, TABLES, frame, static_space
from dcspark.space import build_space

#: A cross-section; the driver runs all of them at a larger size.
NAMES = [
    "predicate_space_labels", "value_overlap_lineitem", "pair_ids_employees", "pli_nation_n_regionkey", "clip_lists_nation", "satisfied_pairs_nation", "fix_counts_labels", "reconstruct_nation",
    "evidence_collapsed_lineitem", "evidence_collapsed_customer", "evidence_tiled_labels", "evidence_pairwise_scan_documents", "evidence_append_events", "covers_len3_eps001_documents", "covers_frontier_documents",
    "dcs_sample_refine_documents", "dcs_approx_customer", "covers_symbols4_documents", "coverage_broadcast_customer", "g1_documents", "check_part_price_ge", "check_labels_cross_le", "check_lineitem_tax_shape",
    "top_offenders_supplier", "segment_g1_cube_orders", "planted_region", "planted_nulls", "rows_scaling_lineitem", "interval_join_events", "grid_join_nation", "stream_key_monitor_sliding_events",
    "stream_fd_monitor_events", "udtf_predicate_space",
]


@pytest.fixture(scope="module")
def con(small):
    return connect(small)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, small, con, name):
    assert difference(spark, QUERIES[name], ORACLES[name], small, con) == ""


@pytest.mark.parametrize("name", list(TABLES))
def test_spelled_out_spaces(spark, small, name):
    folder = small.replace("0.001", "0.01")  # smaller tables overlap where larger ones do not
    assert build_space(frame(spark, folder, name)).groups == static_space(name).groups


def test_entry(spark):
    import __spark_entry__

    df = __spark_entry__.entry(spark)
    assert df.count() > 0 and "dc" in df.columns
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
