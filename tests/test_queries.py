"""Registered queries against their SQL on the smallest tables."""

import pytest

import __spark_entry__ as entry

NAMES = [
    "rc_event_gaps", "rc_acct_by_nation", "rc_conv_turns", "seg_customer_span__no_filter", "prefix_sum_orders_by_date", "prefix_seg_user_events",
    "compact_dense_pos", "balance_orders_pieces", "slabs_equi_depth_counts", "join_asof_last_error", "agg_cube", "win_lag_lead", "udtf_canonical_slabs",
    "udtf_left_index_table_arg", "join_lateral", "agg_pivot", "st_tumbling", "st_stream_interval_join", "st_static_range_count", "st_stateful_count",
]


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, sf, duck, name):
    got = entry.queries()[name](spark, sf)
    rel = duck.sql(entry.oracle_sql()[name])
    cols = sorted(got.columns)
    assert cols == sorted(rel.columns)
    rows = lambda names, data: sorted(str(tuple(dict(zip(names, r))[c] for c in cols)) for r in data)
    assert rows(got.columns, [tuple(r) for r in got.collect()]) == rows(rel.columns, rel.fetchall())


def test_every_sql_belongs_to_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
