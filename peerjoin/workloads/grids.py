"""Rank tests, aggregates, frames, NULL studies and the two grids, each under every strategy that may evaluate it."""

from __future__ import annotations

from functools import partial

from pyspark.sql import functions as F

from ..operators.nth import nth_high, nth_low
from ..operators.peers import positional
from ..operators.windows import windowed
from ..plans.spec import Frame, TableFacts, WindowItem, by
from ..sources.tables import BOUNDS, EVENTS, LINES, ORDERS, ORDERS_NULLS, grid_sql, view
from .registry import add, add_choice, add_nested, add_recognized, add_text, blocked_prefix_agg, rows_frame_join

KEYED = TableFacts((frozenset(["id"]),))
SOLID = TableFacts((frozenset(["id"]),), frozenset(["b", "c", "id", "v"]))
GRID = TableFacts((frozenset(["a"]),), frozenset(["a", "b", "c"]))
TOP = ("sort_window", "sort_window_pure", "group_nth", "key_topn", "peer_agg")
ONE = ("sort_window", "sort_window_pure", "group_extreme", "group_nth", "key_topn", "row_topn", "peer_agg")

#: Outer conditions where restricting groups is the feature. Both keep a share of the rows that doesn't change with the table's size.
LATE = "c >= TIMESTAMP '2001-06-15'"
SOME_GROUPS = "b < 20"

# Window functions: the window form and the form without it.
_CARRY = ("b", "c", "id")
for _f in ("rank", "dense_rank"):
    add_nested(f"wf_{_f}", ORDERS, _CARRY, WindowItem(_f, None, ("b",), by("c")), None, ("sort_window", "peer_agg"), SOLID)
add_nested("wf_row_number", ORDERS, _CARRY, WindowItem("row_number", None, ("b",), by("c", "id")), None, ("sort_window", "peer_agg"), SOLID)
for _f, _arg in (("ntile", "4"), ("percent_rank", None), ("cume_dist", None)):
    _item = WindowItem(_f, _arg, ("b",), by("c", "id"))
    add_nested(f"wf_{_f}", ORDERS, _CARRY, _item, None, ("sort_window", "places"), SOLID, more={"places": lambda q: positional(q.source.select("b", "c", "id"), q.item.func, q.item.arg, ("b",), q.item.order_by, alias="w")})
for _f in ("min", "max", "avg", "sum", "count", "count_star"):
    add_nested(f"wf_agg_{_f}", ORDERS, _CARRY, WindowItem(_f, None if _f == "count_star" else "v", ("b",), by("c")), None, ("sort_window", "peer_agg"), SOLID)
for _f, _arg, _sql in (
    ("lead", 1, "lead(v, 1)"), ("lag", 2, "lag(v, 2)"), ("first_value", 1, "first_value(v)"), ("last_value", 1, "last_value(v)"), ("nth_value", 3, "nth_value(v, 3)"),
):
    _over = "OVER (PARTITION BY b ORDER BY c, id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)" if "value" in _f else "OVER (PARTITION BY b ORDER BY c, id)"
    _text = f"SELECT b, c, id, {_sql} {_over} AS w FROM ({ORDERS}) alpha"
    add(f"wf_{_f}", lambda spark, folder, text=_text: view(spark, folder, text), _text)
    add(f"wf_{_f}_places", lambda spark, folder, f=_f, k=_arg: positional(view(spark, folder, ORDERS), f, "v", ("b",), by("c"), ("id",), k).select("b", "c", "id", "w"), _text)

# Frames, as window and as join.
_MONTH = Frame("range", "-INTERVAL 30 DAY", 0)
for _name, _func, _frame in (
    ("range_interval", "count_star", _MONTH), ("range_both", "sum", Frame("range", "-INTERVAL 30 DAY", "INTERVAL 30 DAY")), ("range_following", "max", Frame("range", 0, "INTERVAL 60 DAY")), ("range_unbounded", "count_star", Frame("range", None, "INTERVAL 10 DAY")),
):
    _item = WindowItem(_func, None if _func == "count_star" else "v", ("b",), by("c^"), _frame)
    add_nested(f"frame_{_name}", ORDERS_NULLS, _CARRY, _item, None, ("sort_window", "peer_agg"), KEYED)
    add_nested(f"frame_{_name}", ORDERS_NULLS, _CARRY, _item, SOME_GROUPS, ("restricted_window",), KEYED)
add_nested("frame_distinct_count", ORDERS_NULLS, _CARRY, WindowItem("count_distinct", "v", ("b",), by("c^"), None), None, ("peer_agg",), KEYED)
for _name, _lo, _hi in (("rows_both", -2, 2), ("rows_preceding", -3, -1), ("rows_following", 1, 2), ("rows_unbounded", None, 0), ("rows_to_end", 0, None)):
    _item = WindowItem("sum", "v", ("b",), by("c", "id"), Frame("rows", _lo, _hi))
    add_nested(f"frame_{_name}", ORDERS, _CARRY, _item, None, ("sort_window", "rows_frame_join"), SOLID, more={"rows_frame_join": rows_frame_join})
    add_nested(f"frame_{_name}", ORDERS, _CARRY, _item, LATE, ("restricted_window",), SOLID)

# Rank tests: three functions, three tests, tied and untied orders.
for _f in ("rank", "dense_rank"):
    for _src, _alpha, _facts in (("orders", ORDERS, SOLID), ("events", EVENTS, SOLID), ("lineitem", LINES, TableFacts((), frozenset(["b", "c", "id", "v"])))):
        _cols = ("b", "c", "id", "ln", "v") if _src == "lineitem" else ("b", "c", "id", "v")
        for _tag, _test in (("eq1", "w = 1"), ("eqn", "w = 3" if _src == "events" and _f == "dense_rank" else "w = 5"), ("ltn", "w < 5")):
            _s = ONE if _tag == "eq1" else TOP
            # Peers and per-row values cost the square of a group; few event types make large groups.
            _s = [x for x in _s if x not in ("row_topn", "peer_agg")] if _src != "orders" else _s
            # Few event types have a fifth place from below, where values are much tied; from above they do.
            _order = "-c_" if _src == "events" and _f == "rank" and _tag == "eqn" else "c"
            add_nested(f"rank_{_f}_{_tag}_{_src}", _alpha, _cols, WindowItem(_f, None, ("b",), by(_order)), _test, _s, _facts)
for _tag, _test, _s in (("eq1", "w = 1", (*ONE, "group_argmin")), ("eqn", "w = 5", TOP), ("ltn", "w < 5", TOP)):
    add_nested(f"rank_row_number_{_tag}_orders", ORDERS, ("b", "c", "id", "v"), WindowItem("row_number", None, ("b",), by("c", "id")), _test, _s, SOLID)
add_nested("rank_mixed_order", ORDERS, ("b", "c", "id", "v"), WindowItem("row_number", None, ("b",), by("-c", "id")), "w < 3", TOP, SOLID)

# NULLs in the partition and the order column, under the four placements.
for _lead in ("first", "last"):
    for _dir in ("asc", "desc"):
        _key = ("-" if _dir == "desc" else "") + "c" + ("^" if _lead == "first" else "_")
        for _tag, _test, _s in (("eq1", "w = 1", ("sort_window", "group_extreme", "group_nth", "key_topn", "peer_agg")), ("lt4", "w < 4", ("group_nth", "key_topn"))):
            add_nested(f"null_{_lead}_{_dir}_{_tag}", ORDERS_NULLS, ("b", "c", "id", "v"), WindowItem("rank", None, ("b",), by(_key)), _test, _s, KEYED)
        add_nested(f"null_{_lead}_{_dir}_sum", ORDERS_NULLS, ("b", "c", "id", "v"), WindowItem("sum", "v", ("b",), by(_key)), "v < 5000000", ("sort_window", "peer_agg", "restricted_window"), KEYED)

# Aggregates by partition, by partition and order, by order alone, by neither.
for _f in ("min", "max", "sum", "avg", "count", "count_distinct"):
    for _shape, _groups, _order in (("pb", ("b",), ()), ("pbob", ("b",), ("c",)), ("ob", (), ("c",)), ("none", (), ())):
        _item = WindowItem(_f, "v", _groups, by(*_order))
        add_nested(f"agg_{_f}_{_shape}", ORDERS, ("b", "c", "id"), _item, None, ["peer_agg"] if _f == "count_distinct" else ["sort_window", "peer_agg"], SOLID)
        if _groups and _f != "count_distinct":
            add_nested(f"agg_{_f}_{_shape}", ORDERS, ("b", "c", "id"), _item, LATE, ["restricted_window"], SOLID)
for _f in ("sum", "count_star", "avg", "min", "max"):
    _item = WindowItem(_f, None if _f == "count_star" else "v", ("b",), by("c"))
    add_nested(f"agg_{_f}_blocks", EVENTS, ("b", "c", "id"), _item, None, ("blocked",), SOLID, more={"blocked": partial(blocked_prefix_agg, width=8)})
add_nested("agg_sum_lateral", ORDERS, ("b", "c", "id"), WindowItem("sum", "v", ("b",)), None, ("peer_agg_lateral", "peer_agg_row_join"), SOLID)

# The per-group grid: one row a group by its unique column.
for _tab, _padded in (("rtab", False), ("ptab", True)):
    _alpha, _cols = grid_sql(150, _padded), ("a", "b", "c", *(("padding",) if _padded else ()))
    add_nested(f"pergroup_{_tab}", _alpha, _cols, WindowItem("row_number", None, ("b",), by("a")), "w = 1", (*(s for s in ONE if s != "row_topn"), "group_argmin"), GRID)
    add_nested(f"nth5_{_tab}", _alpha, _cols, WindowItem("rank", None, ("b",), by("a")), "w = 5", ("sort_window", "sort_window_pure", "group_nth", "group_nth_sql", "key_topn", "key_topn_lateral"), GRID)
    add_nested(f"topless5_{_tab}", _alpha, _cols, WindowItem("rank", None, ("b",), by("a")), "w < 5", ("sort_window", "sort_window_pure", "group_nth", "key_topn"), GRID)
for _groups in (1, 4, 15, 45, 450, 1500, 4500):
    # A row's own top values cost rows times values of a group: small groups alone.
    _s = ("sort_window", "group_extreme", "key_topn", *(("row_topn", "key_topn_lateral", "peer_agg") if _groups >= 1500 else ()))
    add_nested(f"pergroup_distinct{_groups}", grid_sql(_groups), ("a", "b", "c"), WindowItem("row_number", None, ("b",), by("a")), "w = 1", _s, GRID)
    if _groups >= 1500:
        for _tag, _test in (("nth3", "w = 3"), ("topless3", "w < 3")):
            add_nested(f"{_tag}_distinct{_groups}", grid_sql(_groups), ("a", "b", "c"), WindowItem("rank", None, ("b",), by("a")), _test, ("group_nth", "key_topn", "row_topn", "peer_agg"), GRID)
add("pergroup_extreme_orders", lambda spark, folder: _latest(spark, folder, "group_extreme"), f"SELECT b, c, id, v FROM (SELECT *, rank() OVER (PARTITION BY b ORDER BY c DESC NULLS LAST) AS w FROM ({ORDERS}) alpha) t WHERE w = 1")
add("pergroup_sort_orders", lambda spark, folder: _latest(spark, folder, "sort_window"), f"SELECT b, c, id, v FROM (SELECT *, rank() OVER (PARTITION BY b ORDER BY c DESC NULLS LAST) AS w FROM ({ORDERS}) alpha) t WHERE w = 1")


def _latest(spark, folder: str, strategy: str):
    """Each customer's latest orders, ties kept."""
    from ..plans.choose import RUN
    from ..plans.spec import nested

    return RUN[strategy](nested(view(spark, folder, ORDERS), ("b", "c", "id", "v"), WindowItem("rank", None, ("b",), by("-c_")), "w = 1", SOLID))


# The aggregate grid: an outer condition that keeps few rows.
for _f in ("count_star", "min"):
    # Ordered by the unique column, filtered by the other one; pbob_c orders by the filtered column itself.
    for _shape, _order in (("pb", ()), ("pbob", ("a",)), ("pbob_c", ("c",))):
        for _bound in (1, 4, 32, 256, 2048):
            _s = ["sort_window", "peer_agg", "restricted_window", *(["peer_agg_lateral"] if _shape == "pb" else [])]
            add_nested(f"aggsel_{_f}_{_shape}_{_bound}", grid_sql(150), ("a", "b", "c"), WindowItem(_f, None if _f == "count_star" else "a", ("b",), by(*_order)), f"c < {_bound}", _s, GRID)
assert 2048 in BOUNDS

# Several values in one query; ranks put back; the choice by each policy.
_PAIR = (WindowItem("sum", "v", ("b",), by("c"), alias="s"), WindowItem("count_star", None, ("b",), alias="n"), WindowItem("max", "v", (), alias="top"))
add_nested("multi_window", ORDERS, ("b", "id"), _PAIR, None, ("sort_window", "peer_agg"), SOLID)
add_nested("multi_window_test", ORDERS, ("b", "id"), (WindowItem("rank", None, ("b",), by("c")), WindowItem("sum", "v", ("b",), alias="s")), "w = 1", ("sort_window", "peer_agg"), SOLID)
add_nested("multi_window_test", ORDERS, ("b", "id"), (WindowItem("rank", None, ("b",), by("c")), WindowItem("sum", "v", ("b",), alias="s")), "w = 1 AND b % 50 = 7", ("restricted_window",), SOLID)
for _tag, _test in (("eq1", "w = 1"), ("eqn", "w = 3"), ("ltn", "w < 4")):
    _s = ("group_nth", "key_topn", *(("group_extreme",) if _tag == "eq1" else ()))
    add_nested(f"keep_rank_{_tag}", ORDERS, ("b", "c", "id"), WindowItem("rank", None, ("b",), by("c")), _test, _s, SOLID, keep_rank=True)
add_nested("mixed_condition", ORDERS, ("b", "c", "id", "v"), WindowItem("avg", "v", ("b",)), "5 * v < w", ("sort_window", "peer_agg"), SOLID)
add_nested("mixed_condition", ORDERS, ("b", "c", "id", "v"), WindowItem("avg", "v", ("b",)), f"5 * v < w AND {LATE}", ("restricted_window",), SOLID)
for _policy in ("linear", "selfjoin", "cost", "rule", "oracle", "adaptive"):
    add_choice(f"choose_{_policy}", grid_sql(150), ("a", "b", "c"), WindowItem("min", "a", ("b",), by("c")), "c < 32", _policy, GRID)
    add_choice(f"choose_{_policy}_pergroup", grid_sql(150), ("a", "b", "c"), WindowItem("rank", None, ("b",), by("a")), "w = 1", _policy, GRID)

# The N-th value as an aggregate.
for _end, _fn in (("low", nth_low), ("high", nth_high)):
    for _kind in ("all", "distinct"):
        _d = "DISTINCT " if _kind == "distinct" else ""
        _dir = "ASC NULLS FIRST" if _end == "low" else "DESC NULLS LAST"
        _text = f"WITH g AS (SELECT DISTINCT b FROM ({EVENTS}) x), r AS (SELECT b, c, row_number() OVER (PARTITION BY b ORDER BY c {_dir}) AS k FROM (SELECT {_d}b, c FROM ({EVENTS}) y) z) SELECT g.b, r.c AS nth, r.b IS NOT NULL AS found FROM g LEFT JOIN r ON g.b = r.b AND r.k = 5"
        for _impl in ("sql", "collect", "arrow", "peel"):
            add(f"nth_agg_{_end}_{_kind}_{_impl}", lambda spark, folder, fn=_fn, k=_kind, i=_impl: fn(view(spark, folder, EVENTS), ["b"], "c", 5, k == "distinct", i), _text)

# The rewriting tool's text, run as it is.
add_text("sqltext_min", grid_sql(150), ("a", "b", "c"), WindowItem("min", "a", ("b",)), "c < 32", ("sort_window", "peer_agg"), GRID)
add_text("sqltext_eq1", grid_sql(150), ("a", "b", "c"), WindowItem("rank", None, ("b",), by("a")), "w = 1 AND c < 2048", ("group_extreme", "key_topn", "group_nth"), GRID)
for _f in ("rank", "dense_rank"):
    for _tag, _test in (("eqn", "w = 3"), ("ltn", "w < 4")):
        add_text(f"sqltext_{_f}_{_tag}", ORDERS, ("b", "c", "id", "v"), WindowItem(_f, None, ("b",), by("c")), _test, ("key_topn", "group_nth"), SOLID)

# Queries read from their own SQL text, rewritten, and held against that text. A closing ORDER BY is put back.
_RECOGNIZED = (
    ("rank", "b, c, id, rank() OVER (PARTITION BY b ORDER BY c DESC) AS w", "b, c, id", "w = 1", ("sort_window", "group_extreme", "group_nth", "key_topn")),
    ("ltn", "b, c, id, dense_rank() OVER (PARTITION BY b ORDER BY c) AS w", "id, b", "w <= 2 AND id >= 10", ("sort_window", "group_nth", "key_topn", "peer_agg")),
    ("month", "b, c, id, count(*) OVER (PARTITION BY b ORDER BY c RANGE BETWEEN INTERVAL 30 DAY PRECEDING AND CURRENT ROW) AS w", "b, c, id, w", "w > 1", ("sort_window", "peer_agg")),
    ("span", "b, v, id, max(v) OVER (PARTITION BY b ORDER BY id RANGE BETWEEN 500 PRECEDING AND 500 FOLLOWING) AS w", "b, v, id, w", "v < w", ("sort_window", "peer_agg")),
    ("rows", "b, v, id, sum(v) OVER (PARTITION BY b ORDER BY id ROWS BETWEEN 2 PRECEDING AND 1 FOLLOWING) AS w", "b, v, id, w", "v * 2 > w", ("sort_window", "rows_frame_join")),
    ("whole", "b, v, id, min(v) OVER (PARTITION BY b ORDER BY c ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS w", "id, w, v", "v > 2 * w", ("sort_window", "peer_agg")),
    ("several", "b, id, v, sum(v) OVER (PARTITION BY b ORDER BY c) AS s, count(*) OVER (PARTITION BY b) AS n", "b, id, v, s, n", "n > 5 AND 3 * v < s", ("sort_window", "peer_agg")),
)
for _name, _list, _shown, _test, _s in _RECOGNIZED:
    add_recognized(f"recognized_{_name}", f"SELECT {_shown} FROM (SELECT {_list} FROM ({ORDERS}) alpha) t WHERE {_test} ORDER BY id", _s, SOLID)

# Worked example: the three ranks over readings with repeats, some of them NULL. A reading is a customer's balance in hundreds, debts give none.
_READINGS = "SELECT CASE WHEN c_acctbal >= 0 THEN CAST(floor(c_acctbal / 100) AS BIGINT) END AS temp FROM {customer}"
add(
    "example_ranks",
    lambda spark, folder: windowed(windowed(view(spark, folder, _READINGS), WindowItem("rank", None, (), by("temp_"), alias="rank")), WindowItem("dense_rank", None, (), by("temp_"), alias="dense")).withColumn("rn", F.expr("row_number() OVER (ORDER BY temp NULLS LAST)")),
    f"SELECT temp, CAST(rank() OVER (ORDER BY temp NULLS LAST) AS INTEGER) AS rank, CAST(dense_rank() OVER (ORDER BY temp NULLS LAST) AS INTEGER) AS dense, CAST(row_number() OVER (ORDER BY temp NULLS LAST) AS INTEGER) AS rn FROM ({_READINGS}) t",
)
