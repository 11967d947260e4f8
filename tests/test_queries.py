"""Registered queries against their SQL on the smallest tables (a choice that covers each part)."""

import os

import pandas as pd
import pytest

NAMES = """triangle_edit_benchwords_d2 triangle_edit_benchreads_d4 window_edit_benchreads_d4 fixed_chunk_hamming_letters_d2 ball_half_hamming_letters_d2 window_edit_benchwords_d3 window_variant_hot_split block_jaccard_nations_t80 prefix_jaccard_docs_t80
sweep_triangle_strandshalf window_indel_benchwords_d2 window_candidates_benchwords_d2 minhash_recall_docs_t80 exact_classes_strands fixed_chunk_size8_substitution_strands_d3
fixed_chunk_hamming_signs_d16 grid_edit_benchmark_conversations_d1 cost_triangle_k4 cost_cell_load cost_windows_words_d2 cost_blocks_nations_t80 cost_blocks_docs_t90 cost_candidates_blocks_nations_t80 cost_growth_blocks_docs
cost_candidates_benchwords_d2 cost_skyline cost_growth relation_budget window_profile block_width_table ablation_fixed_chunk_recall
op_join_asof op_join_range op_agg_cube op_agg_approx_distinct op_url_functions op_window_running_sum op_window_range_frame op_map_functions op_sql_surface op_udtf_windows op_stream_tumbling op_stream_session op_stream_static_pieces op_stream_dedup_pairs
op_stream_stateful_index app_top_similar""".split()


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, sf, name):
    duckdb = pytest.importorskip("duckdb")
    import __spark_entry__ as entry

    con = duckdb.connect()
    for file in os.listdir(sf):
        con.execute(f"CREATE VIEW {file.removesuffix('.parquet')} AS SELECT * FROM read_parquet('{sf}/{file}')")
    got, want = entry.queries()[name](spark, sf).toPandas(), con.execute(entry.oracle_sql()[name]).df()
    columns = sorted(got.columns)
    assert columns == sorted(want.columns) and len(got) == len(want)
    order = lambda df: df[columns].sort_values(columns).reset_index(drop=True)
    pd.testing.assert_frame_equal(order(got), order(want), check_dtype=False, rtol=1e-12)


def test_every_sql_has_a_query():
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_sweeps_over_the_documents_equal_brute_force(spark, tmp_path):
    """The queries that have no SQL, on tables that are small enough for it."""
    duckdb = pytest.importorskip("duckdb")
    from simjoin.operators import triangle
    from simjoin.operators.spec import JoinSpec
    from simjoin.plans import costs
    from simjoin.queries import recipes as R
    from simjoin.queries.joins import QUERIES
    from simjoin.sources import workloads as W

    text = "the quick brown fox jumps over the lazy dog and the quiet brown fax jumped over a hazy bog "
    docs = spark.createDataFrame([(i, text[i:] + text[: 40 + i] * 2) for i in range(5)], "doc_id long, text string")
    docs.coalesce(1).write.parquet(str(tmp_path / "documents.parquet"))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM read_parquet('{tmp_path}/documents.parquet/*.parquet')")
    small = str(tmp_path)
    for items, sql, top in ((W.words(spark, small), R.words("documents"), 6), (W.strands(spark, small), R.strands("documents", "doc_id"), 8)):
        want = con.execute(R.by_threshold(R.edit_pairs(sql, top), range(1, top + 1))).fetchall()
        assert sorted(map(tuple, costs.pairs_by_threshold(triangle.triangle_join(items, JoinSpec("edit", d=top)), range(1, top + 1)).collect())) == sorted(want) and want[-1][1] > 0
    want = con.execute(R.edit_pairs(R.strands("documents", "doc_id"), 2)).fetchall()
    assert sorted(map(tuple, QUERIES["window_edit_docstrands_d2"](spark, small).collect())) == sorted(want)
