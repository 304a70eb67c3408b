"""Which strategies may evaluate a query, and why the others may not."""

from __future__ import annotations

from .spec import AGGREGATES, RANKS, NestedWindowQuery, Unsupported

STRATEGIES = ("sort_window", "restricted_window", "group_extreme", "group_argmin", "group_nth", "key_topn", "row_topn", "peer_agg", "rows_frame_join", "blocked_prefix_agg")


def _key_known(q: NestedWindowQuery) -> bool:
    i = q.item
    return q.facts.is_key((*i.partition_by, *(k.col for k in i.order_by)))


def refusal(name: str, q: NestedWindowQuery) -> str | None:
    """The reason why a strategy can't take the query, None where it can."""
    i = q.item
    if name in ("sort_window", "restricted_window"):
        if i.func == "count_distinct":
            return "Spark has no DISTINCT inside a window"
        if name == "restricted_window" and (not q.carried or not i.partition_by):
            return "no carried condition to restrict groups by"
        return None
    if name in ("group_extreme", "group_argmin", "group_nth", "key_topn", "row_topn"):
        if len(q.items) > 1:
            return "several window values"
        if i.func not in RANKS or q.test is None:
            return "needs a test of a rank against a constant"
        if not i.order_by:
            return "a rank without an order"
        if i.func == "row_number" and not _key_known(q):
            return "row_number over a partition and order that are not a key is not determined; add a tie column to the order"
        if name in ("group_extreme", "group_argmin") and (q.test.op, q.test.n) not in (("=", 1), ("<", 2)):
            return "takes rank = 1 alone"
        if name == "group_argmin" and not _key_known(q):
            return "takes one row a group: partition and order must be a key"
        if q.keep_rank and q.test.op == "<" and q.mixed:
            return "a mixed condition breaks the prefix that ranks are put back from"
        return None
    if name == "rows_frame_join":
        return None if i.frame and i.frame.kind == "rows" and i.func in AGGREGATES and i.order_by else "needs an aggregate over a ROWS frame"
    if name == "blocked_prefix_agg":
        ok = i.func in ("sum", "count", "count_star", "avg", "min", "max") and len(i.order_by) == 1 and i.frame is None and len(q.items) == 1
        return None if ok else "needs one running aggregate in one order column"
    if name == "peer_agg":
        for item in q.items:
            if item.func == "row_number" and not q.facts.is_key((*item.partition_by, *(k.col for k in item.order_by))):
                return "row_number needs a key"
            if item.func not in (*AGGREGATES, *RANKS):
                return f"no aggregate stands for {item.func}"
            if item.frame and item.frame.kind == "rows":
                return "a ROWS frame counts rows, not values"
            if item.frame and len(item.order_by) != 1:
                return "a RANGE frame with offsets needs one order column"
        return None
    return f"no such strategy: {name}"


def require(name: str, q: NestedWindowQuery) -> None:
    if why := refusal(name, q):
        raise Unsupported(f"{name}: {why}")


def applicable(q: NestedWindowQuery) -> list[str]:
    return [s for s in STRATEGIES if refusal(s, q) is None]


def refusals(q: NestedWindowQuery) -> dict[str, str]:
    return {s: why for s in STRATEGIES if (why := refusal(s, q))}
