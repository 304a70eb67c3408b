"""The plans that keep the window: sort everything, sort what is needed, and what is put back after a rewrite."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame, Window, WindowSpec
from pyspark.sql import functions as F

from ..functions.nullsafe import null_safe_join, order_columns, renamed
from ..plans.spec import NestedWindowQuery, OrderKey, RankTest, Unsupported, WindowItem

GROUP_LIMIT = "spark.sql.optimizer.windowGroupLimitThreshold"


def window_spec(item: WindowItem) -> WindowSpec:
    w = Window.partitionBy(*item.partition_by)
    if item.order_by:
        w = w.orderBy(*order_columns(item.order_by))
    f = item.frame
    if f and f.kind == "rows":
        w = w.rowsBetween(Window.unboundedPreceding if f.lo is None else int(f.lo), Window.unboundedFollowing if f.hi is None else int(f.hi))
    elif f and not isinstance(f.lo, str) and not isinstance(f.hi, str):
        w = w.rangeBetween(Window.unboundedPreceding if f.lo is None else f.lo, Window.unboundedFollowing if f.hi is None else f.hi)
    return w


def _bound(b, name: str) -> str:
    if b is None:
        return f"UNBOUNDED {name}"
    text = str(b)
    back = text.startswith("-")
    return "CURRENT ROW" if text in ("0", "-0") else f"{text.lstrip('-')} {'PRECEDING' if back else 'FOLLOWING'}"


def over_sql(item: WindowItem) -> str:
    """The OVER clause; interval bounds of a RANGE frame are written as text, e.g. '-INTERVAL 30 DAY'."""
    parts = []
    if item.partition_by:
        parts.append("PARTITION BY " + ", ".join(item.partition_by))
    if item.order_by:
        parts.append("ORDER BY " + ", ".join(f"{k.col} {'ASC' if k.asc else 'DESC'} NULLS {'FIRST' if k.nulls_lead else 'LAST'}" for k in item.order_by))
    if item.frame:
        parts.append(f"{item.frame.kind.upper()} BETWEEN {_bound(item.frame.lo, 'PRECEDING')} AND {_bound(item.frame.hi, 'FOLLOWING')}")
    return f"OVER ({' '.join(parts)})"


def function_sql(item: WindowItem) -> str:
    a = item.arg
    return {"count_star": "count(*)", "count_distinct": f"count(DISTINCT {a})"}.get(item.func, f"{item.func}({a or ''})")


def aggregate(item: WindowItem, arg: Column | None) -> Column:
    return {
        "min": F.min, "max": F.max, "sum": F.sum, "avg": F.avg, "count": F.count, "count_distinct": F.count_distinct,
        "count_star": lambda _: F.count(F.lit(1)),
    }[item.func](arg)


def windowed(df: DataFrame, item: WindowItem) -> DataFrame:
    if item.func == "count_distinct":
        raise Unsupported("Spark has no DISTINCT inside a window")
    if item.frame and (isinstance(item.frame.lo, str) or isinstance(item.frame.hi, str)):
        return df.withColumn(item.alias, F.expr(f"{function_sql(item)} {over_sql(item)}"))
    w = window_spec(item)
    if item.func in ("rank", "dense_rank", "row_number", "percent_rank", "cume_dist"):
        value = getattr(F, item.func)()
    elif item.func == "ntile":
        value = F.ntile(int(item.arg))
    else:
        value = aggregate(item, F.col(item.arg) if item.arg else None)
    return df.withColumn(item.alias, value.over(w))


def test_condition(alias: str, test: RankTest) -> Column:
    return F.col(alias) == test.n if test.op == "=" else F.col(alias) < test.n


def finish(df: DataFrame, q: NestedWindowQuery) -> DataFrame:
    """The mixed part of the outer condition, and the query's columns."""
    return (df.where(q.mixed) if q.mixed else df).select(*q.outputs)


def sort_window(q: NestedWindowQuery, group_limit: bool = True) -> DataFrame:
    """Partition, sort, compute, filter. group_limit False hides a rank test from Spark's early stop, so all is sorted."""
    df = q.source
    for item in q.items:
        df = windowed(df, item)
    if q.test:
        cond = test_condition(q.item.alias, q.test)
        if not group_limit:
            # A value that isn't foldable: the optimizer can't tell the limit from it.
            n = F.lit(q.test.n) + F.col(q.item.alias) - F.col(q.item.alias)
            cond = F.col(q.item.alias) == n if q.test.op == "=" else F.col(q.item.alias) < n
        df = df.where(cond)
    return finish(df.where(q.carried) if q.carried else df, q)


def touched(q: NestedWindowQuery, df: DataFrame, item: WindowItem) -> DataFrame:
    """Rows of df in groups that the carried condition leaves a row of. Whole groups stay."""
    if not q.carried or not item.partition_by:
        return df
    keys = q.source.where(q.carried).select(*renamed(df, item.partition_by, "_t_")).distinct()
    return null_safe_join(df, keys, item.partition_by, "_t_", q.facts, "left_semi")


def restricted_window(q: NestedWindowQuery) -> DataFrame:
    """The window over touched groups alone: rows of other groups are never shuffled."""
    if any(set(i.partition_by) != set(q.item.partition_by) for i in q.items):
        raise Unsupported("items partition by different columns")
    return sort_window(q.but(source=touched(q, q.source, q.item)))


def with_rank(q: NestedWindowQuery, survivors: DataFrame) -> DataFrame:
    """Rank values for rows that passed `rank < n` with no other condition: a prefix of each group's order, so ranks hold."""
    if q.test.op == "=":
        return survivors.withColumn(q.item.alias, F.lit(q.test.n))
    return windowed(survivors, q.item)


def reapply_order(q: NestedWindowQuery, run: Callable[[NestedWindowQuery], DataFrame], order: Sequence[OrderKey] | None = None) -> DataFrame:
    """run's result in the query's own order, which a rewrite loses. Columns that the order alone needs are carried hidden."""
    order = q.final_order if order is None else order
    hidden = [k.col for k in order if k.col not in q.outputs]
    wide = q.but(carry=(*q.carry, *(c for c in dict.fromkeys(hidden) if c != q.item.alias)), keep_rank=q.keep_rank or q.item.alias in hidden)
    return run(wide).orderBy(*order_columns(order)).select(*q.outputs)
