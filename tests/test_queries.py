"""Named queries against DuckDB on the smallest tables, and extensions."""

import decimal
import itertools

import duckdb
import pytest

import __spark_entry__ as entry
from pagestruct.extras import has_marker, search_blocks, tree_edit_distance
from pagestruct.extract import extract_structure
from pagestruct import render

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHECKED = (
    "m_blocks_pages m_verdicts m_raw_string m_body_cut m_front_depth m_list_rank m_melted_leaves m_logical_depth_vs_level b_heading_tags b_text_leaves a_match a_page_prf_blocks a_by_split_rollup "
    "a_by_annotator a_kappa a_rel_sibling a_rel_descendant a_coverage a_dataset_stats w_funnel w_split_crosstab w_breadcrumb g_hash_agg g_cube j_asof_snapshot n_range_time t_group_topk s_intersect_all "
    "f_ranges_algebra f_ws_normalise src_csv_roundtrip st_tumbling st_stream_join st_latest_snapshot u_udtf_blocks "
    "m_cond1 m_cond3 m_member_filter m_outline_json m_blocks_r6 m_trial_blocks_r3 m_front_climb_r4 m_truth_ranges m_blank_nodes a_kappa_blocks a_rel_ancestor_headings a_rel_sibling_headings a_assume_position "
    "a_assume_purity a_assume_uniform a_assume_prominence a_cost w_block_search st_pages_stream st_session st_late_drop k_strata_sample d_same_template g_approx_distinct u_arrow_scalar v_doc_order v_off1 v_off4 v_size_tolerance"
).split()


def plain(v):
    if isinstance(v, decimal.Decimal):
        v = float(v)
    if isinstance(v, bool) or v is None:
        return v
    if isinstance(v, (int, float)):
        return None if v != v else round(float(v), 5)
    return str(v)


@pytest.mark.parametrize("name", CHECKED)
def test_query(spark, data, name):
    df = entry.queries()[name](spark, data)
    cols = sorted(df.columns)
    got = sorted(str([plain(r[c]) for c in cols]) for r in df.collect())
    db = duckdb.connect()
    for t in TABLES:
        db.sql(f"create view {t} as select * from '{data}/{t}.parquet'")
    r = db.sql(entry.oracle_sql()[name])
    assert sorted(r.columns) == cols
    at = [r.columns.index(c) for c in cols]
    assert got == sorted(str([plain(x[i]) for i in at]) for x in r.fetchall())


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_entry(spark):
    assert entry.entry(spark).count() == 41


def test_tree_edit_distance():
    t = [(0, "r"), (1, "a"), (2, "b"), (1, "c")]
    assert tree_edit_distance(t, t) == 0
    assert tree_edit_distance(t, [(0, "r"), (1, "a"), (1, "b"), (1, "c")]) == 2  # b leaves a and comes back beside it
    assert tree_edit_distance(t, [(0, "r"), (1, "b"), (1, "c")]) == 1
    assert tree_edit_distance(t, [(0, "r"), (1, "x"), (2, "b"), (1, "c")]) == 1
    assert tree_edit_distance([], t) == 4
    trees = [t, [(0, "r")], [(0, "q"), (1, "a")], [(0, "r"), (1, "a"), (2, "b"), (3, "c")]]
    for a, b, c in itertools.product(trees, repeat=3):
        assert tree_edit_distance(a, c) <= tree_edit_distance(a, b) + tree_edit_distance(b, c)


def test_search_and_markers(spark, data):
    b = extract_structure(render.pages(spark, data, "r4"))
    top = search_blocks(b, "France 1996 Jul", 3).collect()
    assert top and top[0].score >= 2
    assert has_marker("• item") and has_marker("2) x") and not has_marker("plain")
