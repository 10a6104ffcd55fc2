"""Queries against their SQL, the quick ones of each kind."""

import pytest

from graphkeep import queries
from tests.oracle import assert_same

NAMES = [
    "enc_activity_edges", "enc_trade_edges", "enc_web_edges", "enc_dialogue_edges", "enc_corpus_edges", "enc_geography_edges",
    "enc_synth_edges", "enc_similarity_edges", "upd_split_deletes", "upd_support", "d_neighbor_1", "kws_delta", "rpq_size4",
    "scc_quotient", "iso_family3", "iso_delta", "rel_asof_join", "rel_range_join", "rel_salted_join", "rel_top_k",
    "rel_merge_intervals", "rel_sessions", "rel_label_rollup", "meas_ball", "rel_interval_join", "rel_full_diff", "rel_grouped_kernel",
    "rel_relax", "rpq_nfa", "sql_kws", "sql_lowlinks", "sql_word_in_language", "kws_apply_seq", "iso_apply_seq", "scc_apply_seq",
]


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, sf_dir, name):
    assert_same(queries.queries()[name](spark, sf_dir), queries.oracle_sql()[name], sf_dir)


def test_every_oracle_has_a_query():
    assert set(queries.oracle_sql()) <= set(queries.queries())


@pytest.mark.parametrize("name", ["enc_synth_vertices", "enc_synth_edges"])
def test_synthetic_graphs_follow_the_table(spark, sf_dir, tmp_path, name):
    """A vertex for each order; other orders, another graph."""
    at = f"{sf_dir}/orders.parquet"
    spark.read.parquet(at).where("o_orderkey % 3 = 0").write.parquet(f"{tmp_path}/orders.parquet")
    all_rows, some = (queries.queries()[name](spark, d) for d in (sf_dir, str(tmp_path)))
    assert_same(all_rows, queries.oracle_sql()[name], sf_dir)
    assert 0 < some.count() < all_rows.count()


def test_automata_follow_the_table(spark, sf_dir, tmp_path):
    """Expressions of the labels that the table's edges join, and no others."""
    spark.read.parquet(f"{sf_dir}/events.parquet").where("event_type IN ('view', 'click')").write.parquet(f"{tmp_path}/events.parquet")
    got = queries.queries()["rpq_nfa"](spark, str(tmp_path)).collect()
    assert {(r.x, r.y) for r in got} == {(x, y) for x in ("view", "click") for y in ("view", "click")}
    assert all(r.edges > 0 for r in got) and any(r.is_final for r in got)
