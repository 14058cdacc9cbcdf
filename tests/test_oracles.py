"""Queries against their reference SQL on the smallest tables."""

import os

import duckdb
import pytest

import __spark_entry__ as entry

NAMES = [
    "cube_docq", "cube_conv", "cube_weighted_revenue", "features_table2", "marginals_conv", "exact_dice", "exact_rollup2",
    "rollup_pname_noun", "independence_conv_expected", "aic_bic_independence", "mse_mae_independence", "query_error_independence",
    "loglinear_decomposable_docq", "ipf_3sweeps_conv", "em_5steps_conv_profiles", "em_expr_kernel_conv", "em_shuffle_kernel_text2",
    "em_5steps_loglik", "approx_slice", "approx_dice", "cost_counts", "op_asof", "op_interval_join", "op_session_window", "op_window_frames",
    "cube_doc_token", "em_tables_doc_token", "table4_fixed", "table5_fixed", "dice_plan", "rollup2_pruned", "fold_in_conv", "add_dimension_conv",
    "share_and_average",
]
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES.split():
        if os.path.exists(f"{sf}/{t}.parquet"):
            c.execute(f"create view {t} as select * from read_parquet('{sf}/{t}.parquet')")
    return c


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_reference(spark, sf, duck, name):
    df = entry.queries()[name](spark, sf)
    got = sorted((tuple(r[c] for c in sorted(df.columns)) for r in df.collect()), key=repr)
    result = duck.execute(entry.oracle_sql()[name])
    names = [d[0] for d in result.description]
    order = [names.index(c) for c in sorted(names)]
    want = sorted((tuple(r[i] for i in order) for r in result.fetchall()), key=repr)
    assert sorted(df.columns) == sorted(names) and got == want


WORKED = [
    "backward_gov", "backward_strict_gov", "gov_independence", "gov_loglinear", "loglinear_effects_gov_main", "newton_vs_ipf", "params_rc_table",
    "profiles_fig1", "select_gov", "tradeoff_fig2",
]


@pytest.mark.parametrize("name", WORKED)
def test_queries_on_the_document_cube_need_its_tables(spark, tmp_path, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        entry.queries()[name](spark, str(tmp_path))


@pytest.mark.parametrize("name", ["gov_independence", "gov_loglinear", "loglinear_effects_gov_main", "params_rc_table"])
def test_document_cube_equals_reference(spark, sf, duck, name):
    test_query_equals_reference(spark, sf, duck, name)


def test_entry_has_rows_and_names_are_consistent(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
