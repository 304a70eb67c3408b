"""Reads a nested window query from SQL text by way of Spark's analyzed plan.

Uses internal classes of a classic session through its JVM gateway; all such use is in this module. The structured form
(plans.spec.nested) needs none of it.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from .spec import AGGREGATES, RANKS, Frame, NestedWindowQuery, OrderKey, TableFacts, Unsupported, WindowItem, nested


def _seq(x) -> list:
    return [x.apply(i) for i in range(x.size())]


def _kind(node) -> str:
    return node.getClass().getSimpleName()


def recognize_sql(spark: SparkSession, text: str, facts: TableFacts | None = None, keep_rank: bool = False, **tables: DataFrame) -> NestedWindowQuery:
    """A block `SELECT ... FROM (SELECT ..., f(...) OVER (...) AS w FROM alpha) t WHERE ... [ORDER BY ...]`, nothing between.

    Several windows may stand in the inner block, also with frames by ROWS and RANGE. Both select lists must be plain
    columns; a tested rank is dropped from the result unless keep_rank asks for it. tables: what `{name}` in text stands for.

    Refused: LIMIT, DISTINCT and FILTER in a window (which Spark may refuse first), functions without an aggregate or rank form, expressions and casts in
    place of columns (normalize first).
    """
    plan = spark.sql(text, **tables)._jdf.queryExecution().analyzed()
    shown, order = None, ()
    while _kind(plan) in ("Project", "Sort"):
        if _kind(plan) == "Project" and shown is None:
            shown = [_column(e) for e in _seq(plan.projectList())]
        elif _kind(plan) == "Sort":
            order = order or _keys(plan.order())
        plan = _seq(plan.children())[0]
    if _kind(plan) in ("GlobalLimit", "LocalLimit"):
        raise Unsupported("LIMIT in the same block")
    if _kind(plan) != "Filter":
        raise Unsupported(f"no outer condition, but {_kind(plan)}")
    condition = plan.condition().sql()
    node = _seq(plan.children())[0]
    names = None
    while _kind(node) in ("SubqueryAlias", "Project"):
        if _kind(node) == "Project":
            found = [_named(e) for e in _seq(node.projectList())]
            names = names or found
        node = _seq(node.children())[0]
    if _kind(node) in ("GlobalLimit", "LocalLimit"):
        raise Unsupported("LIMIT in the window's block")
    if _kind(node) != "Window":
        raise Unsupported(f"no window below the condition, but {_kind(node)}")
    items = []
    while _kind(node) == "Window":
        items = [_item(a) for a in _seq(node.windowExpressions())] + items
        node = _seq(node.children())[0]
    source = DataFrame(spark._jvm.org.apache.spark.sql.classic.Dataset.ofRows(spark._jsparkSession, node), spark)
    values = {i.alias for i in items}
    # A tested rank comes first: it decides which rewrites there are.
    items.sort(key=lambda i: i.func not in RANKS)
    carry = [n for n in names if n not in values]
    # Spark computes the select list below the window: a name that stands for two columns there can't be told apart.
    below = [c.lower() for c in source.columns]
    if len(set(names)) < len(names) or len(set(below)) < len(below) or not set(carry) <= set(source.columns):
        raise Unsupported("the inner block renames or repeats columns; normalize first")
    q = nested(source, carry, items, _bare(condition), facts, keep_rank)
    return _cut(q, shown).but(final_order=order)


def _cut(q: NestedWindowQuery, shown: list[str] | None) -> NestedWindowQuery:
    """The query with the carried columns that the outer block selects."""
    if shown is None:
        return q
    tested = {q.item.alias} if q.test else set()
    left = {i.alias for i in q.items} - tested - set(shown)
    gone = [c for c in q.carry if c not in shown]
    if left or len(set(shown)) < len(shown) or any(re.search(rf"\b{re.escape(c)}\b", q.mixed or "") for c in gone):
        raise Unsupported("the outer block drops columns that its condition needs, or repeats some")
    return q.but(carry=tuple(c for c in shown if c in q.carry))


def _bare(sql: str) -> str:
    """Without qualifiers, backquotes and the brackets that the printer puts around each comparison; literals stay."""
    parts = re.split(r"('(?:[^'\\]|\\.|'')*')", sql)
    for k in range(0, len(parts), 2):
        plain = re.sub(r"(?:`?\w+`?\.)+(?=`?[A-Za-z_])", "", parts[k])
        plain = re.sub(r"`(\w+)`", r"\1", plain)
        parts[k] = re.sub(r"CAST\((-?\d+) AS (?:INT|BIGINT|DOUBLE)\)", r"\1", plain)
    sql = "".join(parts)
    while m := re.fullmatch(r"\((.*)\)", sql, re.DOTALL):
        depth = 0
        for c in m[1]:
            depth += (c == "(") - (c == ")")
            if depth < 0:
                return sql
        sql = m[1]
    return re.sub(r"\((\w+ (?:=|<=|<) \d+)L?\)", r"\1", sql)


def _named(e) -> str:
    """The name of a window value or of a column as it is."""
    return e.name() if _kind(e) == "Alias" and _kind(e.child()) == "WindowExpression" else _column(e)


def _keys(orders) -> tuple[OrderKey, ...]:
    return tuple(OrderKey(_column(o.child()), _kind(o.direction()).startswith("Asc"), _kind(o.nullOrdering()).startswith("NullsFirst")) for o in _seq(orders))


def _column(e) -> str:
    if _kind(e) != "AttributeReference":
        raise Unsupported(f"not a column: {e.sql()}")
    return e.name()


def _item(alias) -> WindowItem:
    w = alias.child()
    spec, func = w.windowSpec(), w.windowFunction()
    order, groups = _keys(spec.orderSpec()), tuple(_column(e) for e in _seq(spec.partitionSpec()))
    name, arg = func.prettyName(), None
    if _kind(func) == "AggregateExpression":
        inner = func.aggregateFunction()
        name = {"average": "avg"}.get(inner.prettyName(), inner.prettyName())
        args = _seq(inner.children())
        if func.isDistinct() or func.filter().isDefined() or len(args) != 1:
            raise Unsupported(f"DISTINCT, FILTER or several arguments: {func.sql()}")
        if name == "count" and _kind(args[0]) == "Literal" and args[0].value() is not None:
            name = "count_star"
        else:
            arg = _column(args[0])
    name = {"denserank": "dense_rank", "rownumber": "row_number"}.get(name, name)
    if name not in (*AGGREGATES, *RANKS):
        raise Unsupported(f"no rewrite for {name}")
    frame = spec.frameSpecification()
    own = None
    if _kind(frame) == "SpecifiedWindowFrame" and name not in RANKS:
        lo, hi = _bound(frame.lower().sql()), _bound(frame.upper().sql())
        kind = frame.frameType().sql().lower()
        if lo is None and hi is None:
            order = ()  # the whole group, in whatever order
        elif kind == "rows" or (lo, hi) != (None, 0):
            own = Frame(kind, lo, hi)
    return WindowItem(name, arg, groups, order, own, alias.name())


def _bound(text: str) -> int | str | None:
    """A bound as Frame has it: None, rows or a distance from the current row, or an interval's text, signed."""
    if "UNBOUNDED" in text:
        return None
    if "CURRENT" in text:
        return 0
    if m := re.fullmatch(r"\(?(-?) ?INTERVAL '(-?)(\d+)' (DAY|HOUR|MINUTE|SECOND|MONTH|YEAR)\)?", text):
        return ("-" if (m[1] == "-") != (m[2] == "-") else "") + f"INTERVAL {m[3]} {m[4]}"
    if m := re.fullmatch(r"(?:CAST\()?\(?(-?) ?(\d+)L?\)?(?: AS (?:BIGINT|INT)\))?", text):
        return int(m[1] + m[2])
    raise Unsupported(f"frame bound {text}")
