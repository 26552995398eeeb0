"""Queries against their twins on the smallest tables: every area, the quicker ones."""

import pytest

from pairsieve import registry
from tests.conftest import SF
from tests.harness import compare

SOME = ["text_tokens", "text_mask", "filter_chain", "filter_funnel", "filter_number_shares", "pairs_turns", "pairs_vectors", "novelty_filter", "select_budget_10pct", "measure_averages", "measure_ranks", "sv_cosine", "sv_mean", "sv_mahalanobis_2d", "op_join_asof", "op_join_range", "op_join_interval", "op_agg_cube", "op_win_range_interval", "op_udf_table", "op_format_csv", "stream_filter", "stream_sliding", "stream_session", "wl_vectors"]


@pytest.mark.parametrize("name", SOME)
def test_twin(spark, con, name):
    assert compare(registry.QUERIES[name](spark, SF), con, registry.SQL[name]) == ""


def test_every_twin_has_a_query():
    assert not registry.SQL.keys() - registry.QUERIES.keys()


def test_entry_imports():
    import __spark_entry__ as e

    assert "novelty_filter" in e.queries() and e.oracle_sql().keys() <= e.queries().keys()
