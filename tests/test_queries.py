"""Named queries against DuckDB on the smallest tables; the driver does the same for all of them on larger ones."""

from __future__ import annotations

import duckdb
import pytest

from orbits import queries, surface  # noqa: F401  surface registers its queries
from orbits.sources.workloads import TABLES

SF = "/root/testdata/sf0.001"
CHOSEN = (
    "fn_sim_states fn_page_ring coords_preorder coords_subtree_size level_sizes cut_tree bit_rank perm_inverse_sampled lca_pairs leftmost_leaf arr_majority grid_select grid_dominance tree_cover "
    "pos_min pos_count_extraction pos_select_unrolled pos_huge_k negpt_majority negpt_sampled_t4 negpt_steps_histogram rho_inverse_sampled rho_inverse_hashed rho_sampled negpt_cycle_long_k neg_select neg_wide_window nav_meeting_labelled nav_same_time nav_next_labelled_parts nav_nth_labelled_range "
    "nav_prev_labelled extract_forest pre_rank_labelled base_all_answers scan_csv source_generator join_interval join_asof agg_cube_shape udtf_walk sql_recursive_walk alg_power stream_tumbling stream_transitions stream_stream_join"
).split()


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF}/{t}.parquet')")
    return con


def same(v):
    return round(v, 9) if isinstance(v, float) else v


@pytest.mark.parametrize("name", CHOSEN)
def test_agrees_with_sql(name, spark, duck):
    df = queries.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted((tuple(same(r[c]) for c in cols) for r in df.collect()), key=repr)
    cur = duck.execute(queries.SQL[name])
    at = [[d[0] for d in cur.description].index(c) for c in cols]
    assert got == sorted((tuple(same(r[k]) for k in at) for r in cur.fetchall()), key=repr)


def test_names():
    assert set(queries.SQL) <= set(queries.QUERIES) and len(queries.QUERIES) > 200
