"""Legality, splitting, choice, and the shape of plans."""

from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from peerjoin.measures import differences
from peerjoin.operators.nth import bounded_nth
from peerjoin.operators.peers import blocked_prefix_agg, peer_agg
from peerjoin.operators.ranks import group_extreme, group_nth, key_topn
from peerjoin.operators.windows import restricted_window, sort_window
from peerjoin.plans.choose import POLICIES, RUN, choose, explain_choice
from peerjoin.plans.facts import collect_stats, is_key, measured, refuted_key
from peerjoin.plans.legality import applicable, refusal
from peerjoin.plans.recognize import recognize_sql
from peerjoin.plans.spec import Frame, RankTest, TableFacts, Unsupported, WindowItem, by, conjuncts, nested, split_outer
from peerjoin.plans.sqltext import to_sql, window_sql
from peerjoin.sources.tables import ORDERS, grid_range, plain_sql, view


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def rows(spark, values, schema="b int, c int, id int"):
    return spark.createDataFrame(values, schema)


def ranked(source, func="rank", order=("c",), outer="w = 1", **more):
    return nested(source, tuple(source.columns), WindowItem(func, None, ("b",), by(*order)), outer, **more)


def test_conditions_split():
    item = WindowItem("rank", alias="w")
    assert conjuncts("a = 1 AND b BETWEEN 2 AND 3 AND (c > 4 OR d = ' and ')") == ["a = 1", "b BETWEEN 2 AND 3", "c > 4 OR d = ' and '"]
    assert split_outer("a > 1 AND w <= 3 AND a < w", (item,)) == ("(a > 1)", RankTest("<", 4), "(a < w)")


def test_row_number_without_a_key_is_refused(spark):
    q = ranked(rows(spark, [(1, 5, 1), (1, 5, 2)]), "row_number")
    for s in ("group_extreme", "group_nth", "key_topn", "peer_agg"):
        assert refusal(s, q)
    with pytest.raises(Unsupported, match="tie column"):
        group_extreme(q)


def test_tests_that_the_method_does_not_handle_fall_to_the_window(spark):
    q = ranked(rows(spark, [(1, 5, 1), (1, 6, 2), (1, 7, 3), (1, 8, 4)]), outer="w > 3")
    assert q.test is None and refusal("group_nth", q)
    assert [r["id"] for r in sort_window(q).collect()] == [4]


@pytest.mark.parametrize("order", [("c",), ("-c",), ("c_",), ("-c^",)])
@pytest.mark.parametrize("func", ["rank", "dense_rank"])
@pytest.mark.parametrize("outer", ["w = 1", "w = 2", "w < 3"])
def test_small_groups_ties_and_nulls(spark, order, func, outer):
    values = [(1, 5, 1), (1, 5, 2), (1, 7, 3), (None, None, 4), (None, None, 5), (2, None, 6), (2, 1, 7), (2, 1, 8), (2, 2, 9), (3, 4, 10)]
    q = ranked(rows(spark, values), func, order, outer)
    ref = sort_window(q)
    assert differences(ref, group_nth(q)) == 0
    if outer in ("w = 1", "w = 2"):
        assert differences(ref, key_topn(q)) == 0
        assert differences(ref, peer_agg(q)) == 0
    if outer == "w = 1":
        assert differences(ref, group_extreme(q)) == 0
        assert differences(ref, group_extreme(q, "struct")) == 0


def test_plain_extreme_differs_where_nulls_lead(spark):
    q = ranked(rows(spark, [(1, None, 1), (1, 5, 2)]))
    assert differences(sort_window(q), group_extreme(q, "plain")) > 0
    assert differences(sort_window(q), group_extreme(q, "count")) == 0


def test_floats_order_as_in_a_window(spark):
    q = ranked(rows(spark, [(1, float("nan"), 1), (1, -0.0, 2), (1, 0.0, 3), (1, None, 4), (2, 1.5, 5), (2, float("nan"), 6)], "b int, c double, id int"), "rank", ("-c", "id"), "w < 3")
    assert [r["id"] for r in sort_window(q).orderBy("id").collect()] == [r["id"] for r in group_nth(q).orderBy("id").collect()]


def test_empty_input(spark):
    q = ranked(rows(spark, []))
    for s in ("sort_window", "group_extreme", "group_nth", "key_topn", "peer_agg"):
        assert RUN[s](q).count() == 0 and RUN[s](q).columns == ["b", "c", "id"]


def test_extreme_has_no_window_and_keeps_the_filter_on_the_scan(spark, folder):
    q = nested(view(spark, folder, ORDERS), ("b", "c", "id"), WindowItem("rank", None, ("b",), by("-c_")), "w = 1 AND id < 100", TableFacts(non_null=frozenset("bc")))
    text = plan(group_extreme(q))
    assert "Window" not in text and "PushedFilters: [IsNotNull(o_orderkey), LessThan(o_orderkey,100)" in text


def test_peers_never_compare_all_with_all(spark, folder):
    q = nested(view(spark, folder, ORDERS), ("b", "c", "id"), WindowItem("min", "id", ("b",), by("c")), "id < 100")
    text = plan(peer_agg(q))
    assert "NestedLoop" not in text and "Cartesian" not in text


def test_nth_forms_agree(spark, folder):
    lines = spark.read.parquet(f"{folder}/lineitem.parquet").select("l_suppkey", "l_orderkey")
    ref = bounded_nth(lines, ["l_suppkey"], F.col("l_orderkey"), 4, True, True, "collect")
    for impl in ("sql", "arrow", "peel"):
        assert differences(ref, bounded_nth(lines, ["l_suppkey"], F.col("l_orderkey"), 4, True, True, impl)) == 0


def test_blocks_equal_the_running_window(spark):
    source = rows(spark, [(i % 3, (i * 7) % 50 if i % 11 else None, i) for i in range(300)])
    for func in ("sum", "avg", "min", "max", "count"):
        q = nested(source, ("b", "c", "id"), WindowItem(func, "id", ("b",), by("c")), "id < 40")
        assert differences(sort_window(q), blocked_prefix_agg(q, 8)) == 0


def test_frame_of_rows_is_refused_by_peers(spark):
    q = nested(rows(spark, [(1, 1, 1)]), ("b", "c", "id"), WindowItem("sum", "id", ("b",), by("c"), Frame("rows", -1, 1)))
    assert "rows_frame_join" in applicable(q) and refusal("peer_agg", q)


def test_choice_follows_the_selectivity(spark):
    facts = TableFacts((frozenset(["a"]),), frozenset(["a", "b", "c"]))
    source = grid_range(spark, 100_000, 10)
    few = nested(source, ("a", "b", "c"), WindowItem("min", "a", ("b",)), "c < 4", facts)
    all_ = nested(source, ("a", "b", "c"), WindowItem("min", "a", ("b",), by("c")), "c < 10000", facts)
    # Over 100,000 rows the stages of a join cost more than the sort that they save; in groups a thousand times as large they differ.
    large = lambda q: replace(s := collect_stats(q), pairs=1_000_000 * s.pairs, **{k: 1000 * getattr(s, k) for k in ("n", "g", "p", "n_p")})
    assert choose(few, "cost") == "sort_window"
    assert choose(few, "cost", large(few)) in ("peer_agg", "restricted_window")
    assert choose(all_, "cost", large(all_)) == "sort_window"
    assert choose(all_, "cost") == "sort_window"
    assert choose(few, "linear") == "sort_window" and choose(few, "selfjoin") == "peer_agg"
    assert sum(r["picked"] for r in explain_choice(few)) == 1
    assert set(POLICIES) == {"linear", "selfjoin", "cost", "rule", "oracle", "adaptive"}


def test_an_expensive_source_is_not_read_twice_by_rule(spark):
    source = grid_range(spark, 1000, 10)
    q = nested(source, ("a", "b"), WindowItem("rank", None, ("b",), by("a")), "w = 1", TableFacts(expensive=True))
    assert choose(q, "rule") == "sort_window"
    assert collect_stats(q).n == 1000


def test_facts(spark):
    df = rows(spark, [(1, 1, 1), (1, 2, 2), (1, 2, None)])
    assert is_key(df, ["c", "id"]) and not is_key(df, ["b"])
    assert refuted_key(df, ["b"]) and measured(df, [["c", "id"], ["b"]], ["b", "id"]) == TableFacts((frozenset(["c", "id"]),), frozenset(["b"]))


def test_recognized_text(spark, folder):
    spark.read.parquet(f"{folder}/orders.parquet").createOrReplaceTempView("recognized_orders")
    text = "SELECT * FROM (SELECT o_custkey, o_orderkey, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderdate DESC) AS rn FROM recognized_orders) t WHERE rn <= 2 AND o_custkey < 90"
    q = recognize_sql(spark, text)
    assert q.test == RankTest("<", 3) and q.carried
    assert differences(spark.sql(text).select("o_custkey", "o_orderkey"), RUN["group_nth"](q)) == 0
    with pytest.raises(Unsupported):
        recognize_sql(spark, "SELECT * FROM (SELECT o_custkey, rank() OVER (ORDER BY o_orderkey) AS rn FROM recognized_orders LIMIT 5) t WHERE rn = 1")


def test_written_text_equals_the_window(spark, folder, duck):
    facts = TableFacts((frozenset(["id"]),), frozenset(["b", "c", "id", "v"]))
    for item, outer, strategies in ((WindowItem("rank", None, ("b",), by("c")), "w = 1", ("peer_agg", "group_extreme")), (WindowItem("sum", "v", ("b",), by("c")), "id < 60", ("peer_agg",)), (WindowItem("dense_rank", None, ("b",), by("c")), "w = 2", ("peer_agg",))):
        q = nested(None, ("b", "id"), item, outer, facts)
        for s in strategies:
            a, b = duck.sql(window_sql(plain_sql(ORDERS), q)).fetchall(), duck.sql(to_sql(plain_sql(ORDERS), q, s)).fetchall()
            assert sorted(a) == sorted(b) and a


def test_restricted_window_sorts_touched_groups_alone(spark):
    source = grid_range(spark, 5000, 10)
    q = nested(source, ("a", "b", "c"), WindowItem("sum", "a", ("b",), by("c")), "c < 16")
    assert differences(sort_window(q), restricted_window(q)) == 0


def test_calibration_finds_weights_and_factors():
    from peerjoin.plans.calibrate import fit_factors, fit_weights
    from peerjoin.plans.choose import Cost

    costs = [Cost(1e6 * i, 1e5 * (i % 3), 1e4 * (i % 5), 0, 2 + i % 4) for i in range(1, 40)]
    true = {"scan": 2e-8, "shuffle": 3e-7, "work": 1e-6, "lone": 0.0, "stages": 0.05}
    seconds = [sum(true[t] * getattr(c, t) for t in true) for c in costs]
    found = fit_weights(costs, seconds)
    assert all(abs(found[t] - true[t]) <= 0.02 * max(true[t], 1e-12) for t in true)
    twice = fit_factors(["a", "b"] * 19 + ["a"], costs, [s * (1 + i % 2) for i, s in enumerate(seconds)], found)
    assert abs(twice["a"] - 1) < 0.02 and abs(twice["b"] - 2) < 0.04


def test_plans_of_the_trees(spark, folder):
    from peerjoin.operators.ranks import group_argmin, group_extreme, group_nth, key_topn
    from peerjoin.plans.spec import TableFacts, WindowItem, by, nested
    from peerjoin.sources.tables import grid_sql, view

    facts = TableFacts((frozenset(["a"]),), frozenset(["a", "b", "c"]))
    q = nested(view(spark, folder, grid_sql(15)), ("a", "b", "c"), WindowItem("rank", None, ("b",), by("a")), "w = 1", facts)
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    for df in (group_nth(q), group_argmin(q), group_extreme(q)):
        assert "Window" not in plan(df) and "SortAggregate" not in plan(df)
    two = nested(view(spark, folder, grid_sql(15)), ("a", "b", "c"), WindowItem("rank", None, ("b",), by("c", "-a")), "w = 1", facts)
    assert "SortAggregate" not in plan(group_extreme(two))
    assert plan(key_topn(q)) != plan(group_nth(q))


def test_limit_stops_a_run(spark):
    from pyspark.sql import functions as F

    from peerjoin.measures import best_of

    slow = lambda: spark.range(0, 50_000_000_000, 1, 4).agg(F.sum(F.col("id") % 7).alias("x"))
    took, stopped = best_of(slow, 1, 0.5)
    assert stopped and took == 0.5


RECOGNIZED = "SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, o_orderdate, o_orderstatus, {} AS w FROM recognized_orders) t WHERE {}"


@pytest.mark.parametrize(
    ("value", "outer"),
    [
        ("stddev(o_totalprice) OVER (PARTITION BY o_custkey)", "w > 5"),
        ("sum(2) OVER (PARTITION BY o_custkey)", "w > 5"),
        ("lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate)", "w > 5"),
        ("sum(CAST(o_totalprice AS INT)) OVER (PARTITION BY o_custkey)", "w > 5"),
        ("sum(o_totalprice) OVER (PARTITION BY o_custkey)", "w > 5"),
    ],
)
def test_text_that_no_rewrite_stands_for_is_refused(value, outer, spark, folder):
    spark.read.parquet(f"{folder}/orders.parquet").createOrReplaceTempView("recognized_orders")
    with pytest.raises(Unsupported):
        recognize_sql(spark, RECOGNIZED.format(value, outer))


def test_renamed_columns_are_refused(spark, folder):
    spark.read.parquet(f"{folder}/orders.parquet").createOrReplaceTempView("recognized_orders")
    with pytest.raises(Unsupported):
        recognize_sql(spark, "SELECT * FROM (SELECT o_orderkey AS o_custkey, o_custkey AS o_orderkey, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderdate) AS w FROM recognized_orders) t WHERE w = 1")


def test_literals_stay_in_recognized_conditions(spark):
    rows(spark, [(1, 1, 1), (1, 2, 2), (2, 1, 3)], "b int, c int, id int").selectExpr("*", "if(id = 1, 'a.b', 'it''s') AS `odd name`").createOrReplaceTempView("literals")
    for literal, n in (("a.b", 1), ("it''s", 1), ("b", 0)):
        text = f"SELECT * FROM (SELECT b, id, `odd name`, rank() OVER (PARTITION BY b ORDER BY c) AS w FROM literals) t WHERE w = 1 AND `odd name` = '{literal}'"
        q = recognize_sql(spark, text, keep_rank=True)
        assert differences(spark.sql(text), sort_window(q)) == 0 and sort_window(q).count() == n


def test_a_whole_frame_is_not_a_running_one(spark):
    rows(spark, [(1, 1, 1), (1, 2, 2), (1, 3, 3)]).createOrReplaceTempView("whole_frame")
    text = "SELECT * FROM (SELECT b, c, id, sum(id) OVER (PARTITION BY b ORDER BY c RANGE BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS w FROM whole_frame) t WHERE w >= 6"
    q = recognize_sql(spark, text)
    assert sort_window(q).count() == peer_agg(q).count() == 3


def test_the_order_of_a_query_is_put_back(spark):
    from peerjoin.operators.windows import reapply_order
    from peerjoin.plans.choose import evaluate

    source = rows(spark, [(i % 7, (i * 13) % 31, i) for i in range(70)])
    source.createOrReplaceTempView("unordered")
    text = "SELECT id, b, c, w FROM (SELECT b, c, id, row_number() OVER (PARTITION BY b ORDER BY c, id) AS w FROM unordered) t WHERE w < 4 ORDER BY c DESC, id"
    q = recognize_sql(spark, text, TableFacts((frozenset(["id"]),)), keep_rank=True)
    for run in (RUN["sort_window"], RUN["group_nth"], evaluate):
        got = evaluate(q) if run is evaluate else reapply_order(q, run)
        assert [r["id"] for r in got.collect()] == [r["id"] for r in spark.sql(text).collect()]
    # Neither c nor the tested rank is a result column here.
    bare = q.but(carry=("id",), keep_rank=False, final_order=())
    hidden = reapply_order(bare, RUN["group_nth"], by("w", "-c", "id"))
    assert hidden.columns == ["id"] and [r["id"] for r in hidden.collect()] == [r["id"] for r in spark.sql(text).orderBy("w", F.desc("c"), "id").collect()]


def test_counters_and_shapes(spark, folder):
    from peerjoin.measures import counters, plan_shape

    orders = view(spark, folder, ORDERS)
    df = orders.groupBy("b").count()
    assert plan_shape(df)["HashAggregate"] == 2 and plan_shape(df)["Exchange"] == 1
    c = counters(df)
    assert c["rows"] == df.count() and 0 < c["shuffled_rows"] <= orders.count() and c["shuffled_bytes"] > 0 and c["spilled_bytes"] == 0
    small = spark.read.parquet(f"{folder}/customer.parquet")
    joined = counters(orders.join(F.broadcast(small), F.col("b") == F.col("c_custkey")))
    assert joined["operators"]["BroadcastHashJoin"] == 1 and joined["broadcast_bytes"] > 0 and joined["shuffled_bytes"] == 0
    q = nested(orders, ("b", "id"), WindowItem("rank", None, ("b",), by("c")), "w = 1")
    shapes = {r["strategy"]: r["shape"] for r in explain_choice(q)}
    assert "Window" in shapes["sort_window"] and "Window" not in shapes["group_extreme"]


def test_the_adaptive_policy_picks_one_of_the_two_cheapest(spark):
    from peerjoin.plans.choose import seconds

    facts = TableFacts((frozenset(["a"]),), frozenset(["a", "b", "c"]))
    q = nested(grid_range(spark, 20_000, 10), ("a", "b", "c"), WindowItem("min", "a", ("b",)), "c < 64", facts)
    s = collect_stats(q)
    cheapest = sorted((x for x in applicable(q) if x in RUN), key=lambda x: seconds(q, x, s))[:2]
    assert choose(q, "adaptive", s) in cheapest
    alone = q.but(items=(WindowItem("min", "a", (), by("c")),))
    assert choose(alone, "adaptive") == choose(alone, "cost")
