"""A cross-section of registered queries against brute-force SQL (the driver compares all of them)."""

import pytest

from oracle import compare
from textrel import registry

SOME = [
    "unit_vectors", "const_vector", "const_vector_member", "all_pairs", "noisy_or", "soft_select", "sim_join", "self_join", "naive_join",
    "maxscore_join", "cross_join", "chain_join", "star_join", "cycle_join", "disconnected", "scored_tuples", "threshold_join", "view_top_r",
    "suffix_bound", "probe_work", "average_precision", "w7_blowup", "src_bucketed", "src_csv_round", "join_asof", "join_interval",
    "join_range", "join_skew", "agg_cube", "win_sessionise", "set_except_all", "sub_lateral", "fn_json_variant", "stream_session", "stream_soft_select",
]


@pytest.mark.parametrize("name", SOME)
def test_query_equals_oracle(spark, sf, name):
    compare(spark, sf, registry.QUERIES[name], registry.ORACLES[name])


def test_every_oracle_has_a_query():
    assert set(registry.ORACLES) <= set(registry.QUERIES)
