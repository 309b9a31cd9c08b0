import pytest

import __spark_entry__
from coverblocks import catalogue
from conftest import MIDDLE, SMALL, against_duckdb

SOME = [
    "m02a_uncovered_pairs", "m04b_costs_grouping_sets", "m06_product_vs_measured", "m08_exact_page", "m08c_independent", "m13_compose_lang_gram", "m18b_first", "m18c_link", "m18d_clusters", "m22_pairwise_alpha",
    "b1_per_clause", "c04_matching_pairs", "w01_toy_rule_1", "w07_baseline_gap", "w17_weighted_rules", "w18_fuzzy_spatial", "w19_two_feeds", "w20_missing_values", "p_jaccard", "p_jw", "p_vector", "op_scan_csv_json",
    "op_join_interval", "op_join_asof", "op_join_salted", "op_agg_rollup", "op_win_range", "op_set_except", "op_udtf_expand", "op_sqludf_level", "st_tumbling", "st_session", "st_stream_join", "st_late", "st_dedup", "st_state",
]


@pytest.mark.parametrize("name", SOME)
def test_against_sql(spark, name):
    against_duckdb(spark, catalogue.queries()[name], catalogue.oracle_sql()[name], MIDDLE if name in ("m08_exact_page", "w17_weighted_rules") else SMALL)


def test_normalise_reads_whole_texts(spark):
    name = "op_fn_normalise_whole"
    against_duckdb(spark, catalogue.queries()[name], catalogue.oracle_sql()[name], MIDDLE)
    assert catalogue.queries()[name](spark, MIDDLE).where("char_length(value) > 200").count() > 500


def test_every_oracle_has_a_query():
    assert set(catalogue.oracle_sql()) <= set(catalogue.queries())
    assert len(catalogue.queries()) > 120


def test_entry(spark):
    assert __spark_entry__.entry(spark).count() > 0


def test_nothing_else_imports_the_subpackage():
    import pathlib

    root = pathlib.Path(__spark_entry__.__file__).parent / "coverblocks"
    for p in root.rglob("*.py"):
        if "llm" not in p.relative_to(root).parts:
            assert "llm" not in p.read_text(), p


def test_merging_is_close_to_exact_and_baseline_is_not(spark):
    rows = {r["solver"]: r["cost"] for r in catalogue.queries()["w09_movie_rule"](spark, MIDDLE).collect()}
    assert rows["exact"] <= rows["merge"] <= 1.05 * rows["exact"] and rows["per_clause"] > 2 * rows["exact"]


@pytest.mark.parametrize("name", ["m02_covers_eq1", "m02b_witness", "m16_rules_to_dnf", "m21_vertex_gadget", "m22_pairwise_alpha"])
def test_reads_a_given_table(spark, name):
    """Rows agree with SQL, and change with the table."""
    query, sql = catalogue.queries()[name], catalogue.oracle_sql()[name]
    against_duckdb(spark, query, sql, SMALL)
    assert any(f"FROM {t}" in sql for t in ("part", "orders"))
    if name != "m02_covers_eq1":  # whether a scheme covers is the same on every table
        assert sorted(map(str, query(spark, SMALL).collect())) != sorted(map(str, query(spark, MIDDLE).collect()))
