"""What large tables ask for: peers by blocks, an oracle that ends, joins that leave most rows in place, ties settled."""

import pytest

from peerjoin.measures import counters, differences
from peerjoin.operators.peers import FEW_PEERS, contenders, peer_agg
from peerjoin.operators.ranks import group_extreme
from peerjoin.operators.windows import sort_window
from peerjoin.plans import choose
from peerjoin.plans.spec import TableFacts, WindowItem, by, nested
from peerjoin.workloads import ORACLES, QUERIES


def query(source, func="rank", order=("c",), outer="w = 1", groups=("b",)):
    return nested(source, ("b", "c", "id"), WindowItem(func, None, groups, by(*order)), outer, TableFacts((frozenset(["id"]),)))


def test_peers_of_one_group_of_many_rows(spark):
    # One value far off: even blocks hold all others at first.
    source = spark.range(200_000).selectExpr("id % 2 AS b", "if(id = 7, 1000000000000, id * 31 % 199999) AS c", "id").localCheckpoint()
    for func, outer in (("rank", "w = 1"), ("dense_rank", "w = 5"), ("rank", "w < 4")):
        q = query(source, func, outer=outer)
        assert contenders(q).count() <= 2 * FEW_PEERS
        assert differences(sort_window(q), peer_agg(q)) == 0


@pytest.mark.parametrize("order", [("c^",), ("c_",), ("-c^",), ("-c_",), ("-c_", "-id"), ("c", "id")])
@pytest.mark.parametrize("func,outer", [("rank", "w = 3"), ("dense_rank", "w < 3"), ("dense_rank", "w = 2 AND id > 40")])
def test_contenders_are_enough_with_nulls_and_ties(spark, order, func, outer):
    source = spark.range(300).selectExpr("nullif(id % 5, 0) AS b", "if(id % 7 = 0 OR id % 5 = 3, null, cast(pmod(hash(id), 9) * 3 as int)) AS c", "id")
    for groups in (("b",), ()):
        q = query(source, func, order, outer, groups)
        assert differences(sort_window(q), peer_agg(q)) == 0


def test_the_oracle_stops_a_strategy_at_the_best_time_so_far(spark, monkeypatch):
    took = {"sort_window": 3.0, "group_extreme": 2.0, "group_argmin": 9.0, "group_nth": 9.0, "key_topn": 9.0, "peer_agg": 1.0, "row_topn": 1e9}
    limits = {}

    def timed(fn, limit):
        name = fn()
        limits[name] = limit
        return min(took[name], limit), took[name] > limit

    monkeypatch.setattr(choose, "timed", timed, raising=False)
    monkeypatch.setattr(choose, "RUN", {n: lambda q, n=n: n for n in took})
    q = query(spark.range(9).selectExpr("id % 2 AS b", "id AS c", "id"), order=("id",))
    assert choose.choose(q, "oracle") == "peer_agg"
    assert limits == {"sort_window": float("inf"), "group_extreme": 3.0, "group_argmin": 2.0, "group_nth": 2.0, "key_topn": 2.0, "peer_agg": 2.0, "row_topn": 1.0}


def test_counted_ends_leave_the_rows_of_a_large_source_in_place(spark, tmp_path):
    spark.range(40_000).selectExpr("id % 3 AS b", "id * 7919 % 10007 AS c", "id").write.parquet(str(tmp_path / "t"))
    q = query(spark.read.parquet(str(tmp_path / "t")))
    kept = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "20000")  # the table is larger, its ends are not
    try:
        assert counters(group_extreme(q))["shuffled_rows"] >= 40_000
        assert counters(group_extreme(q, counted=3))["shuffled_rows"] < 100
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", kept)
    assert differences(group_extreme(q, counted=3), sort_window(q)) == 0


def test_orders_of_equal_price_give_the_first(spark, tmp_path):
    import duckdb

    rows = spark.range(4000).selectExpr("id AS o_orderkey", "id % 40 AS o_custkey", "if(id % 40 = 3 OR id % 9 = 0, null, double(id % 3)) AS o_totalprice")
    rows.coalesce(1).write.parquet(str(tmp_path / "one"))
    spark.read.parquet(str(tmp_path / "one")).repartition(5).write.parquet(str(tmp_path / "orders.parquet"))
    c = duckdb.connect()
    c.sql("SET threads = 1")
    c.sql(f"CREATE VIEW orders AS SELECT * FROM '{tmp_path}/one/*.parquet'")
    mine = {(r["o_custkey"], r["cheapest"], r["dearest"]) for r in QUERIES["agg_minby_maxby"](spark, str(tmp_path)).collect()}
    assert mine == set(c.sql(ORACLES["agg_minby_maxby"]).fetchall())
