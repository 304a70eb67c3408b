"""A spread of the registered queries against their SQL; the driver compares all of them."""

import re

import pytest

from peerjoin.workloads import ORACLES, QUERIES

NAMES = sorted(n for i, n in enumerate(sorted(QUERIES)) if n in ORACLES and i % 9 == 0 and not n.startswith("stream_"))
NAMES += ["stream_extreme", "stream_late_dropped", "example_ranks", "tpch_q15_extreme", "frame_range_both_peer_agg", "keep_rank_ltn_group_nth"]


@pytest.mark.parametrize("name", sorted(set(NAMES)))
def test_query_equals_its_sql(name, spark, folder, same_as_sql):
    same_as_sql(QUERIES[name](spark, folder), ORACLES[name])


def test_approximate_distinct_is_close(spark, folder):
    true = spark.read.parquet(f"{folder}/orders.parquet").select("o_custkey").distinct().count()
    assert abs(QUERIES["agg_approx_distinct"](spark, folder).first()[0] - true) <= 0.06 * true


def test_every_query_has_a_name_of_its_own_and_sql():
    assert set(ORACLES) <= set(QUERIES)
    assert set(QUERIES) - set(ORACLES) == {"agg_approx_distinct"}


def test_no_query_is_cut_by_a_fixed_id():
    assert [n for n, sql in ORACLES.items() if re.search(r"\bid\s*(<|<=|BETWEEN)\s*\d", sql)] == []


@pytest.mark.parametrize("name", ["agg_sum_ob_peer_agg", "agg_count_distinct_pbob_peer_agg", "frame_range_interval_peer_agg", "frame_rows_both_rows_frame_join", "multi_window_peer_agg", "agg_sum_lateral_peer_agg_lateral"])
def test_every_order_has_a_value_equal_to_the_sql(name, spark, folder, same_as_sql):
    assert same_as_sql(QUERIES[name](spark, folder), ORACLES[name]) == spark.read.parquet(f"{folder}/orders.parquet").count()


def test_restricted_windows_touch_some_groups_alone(spark, folder, same_as_sql):
    for name in ("agg_sum_pb_restricted_window", "frame_range_both_restricted_window", "frame_rows_both_restricted_window", "multi_window_test_restricted_window"):
        assert 0 < same_as_sql(QUERIES[name](spark, folder), ORACLES[name]) < 750


def test_sorted_and_normalised_rows_are_whole(spark, folder, same_as_sql):
    tables = {t: spark.read.parquet(f"{folder}/{t}.parquet") for t in ("orders", "documents")}
    assert same_as_sql(QUERIES["sort_multi_nulls"](spark, folder), ORACLES["sort_multi_nulls"]) == tables["orders"].count()
    same_as_sql(QUERIES["str_substr"](spark, folder), ORACLES["str_substr"])
    texts = QUERIES["str_normalize"](spark, folder)
    same_as_sql(texts, ORACLES["str_normalize"])
    assert max(len(r["normal"]) for r in texts.collect()) > 40
