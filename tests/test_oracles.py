"""A selection of the registered queries against their DuckDB SQL at the smallest scale."""

import duckdb
import pandas as pd
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHECKED = [
    "bfs_dirop_order_part", "bfs_bottomup_order_part", "bfs_heavy_cust_supp", "bfs_grid2d_cust_part", "bfs_bitmatrix_user_k", "probe_counts_staggered4_order_part",
    "message_counts_order_part", "bytes_per_edge_order_part", "delta_roundtrip_order_part", "layout_cost_order_part", "balance_heavy_cust_supp", "ablation_counts_order_part",
    "validate_broken_level", "components_page_link", "heuristic_path_order_part", "rmat_edges_s8", "dict_page_link", "join_interval_events", "join_asof_user_events",
    "agg_sets_messages", "stream_session_degree", "sql_recursive_khop", "bfs_dirop_doc_near", "bfs_dirop_user_succ", "bfs_joined_dirop_order_part", "observed_probes_staggered_order_part",
    "receive_forward_order_part", "receive_probe_hits_entity", "bytes_per_edge_scan16_order_part", "channel_bytes_order_part", "ablation_in_turn_entity", "grid_growth_rmat", "sink_bucketed_order_part",
]


def as_rows(frame):
    frame = frame[sorted(frame.columns)]
    value = lambda v: None if pd.isna(v) else round(float(v), 6) if isinstance(v, (int, float)) or hasattr(v, "dtype") else str(v)
    return sorted((tuple(value(v) for v in row) for row in frame.itertuples(index=False)), key=repr)


@pytest.mark.parametrize("key", CHECKED)
def test_query_equals_sql(spark, sf, key):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = con.execute(entry.oracle_sql()[key]).df()
    got = entry.queries()[key](spark, sf).toPandas()
    assert set(got.columns) == set(want.columns)
    assert as_rows(got) == as_rows(want)


@pytest.mark.parametrize("key", ["udtf_unpack_packet", "win_running_bytes"])
def test_all_levels_are_there(spark, sf, key):
    test_query_equals_sql(spark, sf, key)
    assert entry.queries()[key](spark, sf).agg({"level": "max"}).first()[0] > 3


def test_the_entry_runs(spark):
    assert entry.entry(spark).count() > 1000


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
