"""Comparison that agrees with window partitions and orders, NULL included; every rewrite shares it."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.spec import OrderKey, TableFacts, Unsupported


def renamed(df: DataFrame, cols: Sequence[str], prefix: str) -> list[Column]:
    return [F.col(c).alias(prefix + c) for c in cols]


def same(left: Column, right: Column, non_null: bool = False) -> Column:
    return left == right if non_null else left.eqNullSafe(right)


def same_group(cols: Sequence[str], prefix: str, facts: TableFacts) -> Column:
    """Equality on cols between a side with bare names and one with prefixed names; NULL matches NULL."""
    return reduce(lambda a, b: a & b, [same(F.col(c), F.col(prefix + c), c in facts.non_null) for c in cols], F.lit(True))


def null_safe_join(left: DataFrame, right: DataFrame, cols: Sequence[str], prefix: str, facts: TableFacts, how: str = "inner", extra: Column | None = None) -> DataFrame:
    """right has the columns prefix + c for c in cols; they are dropped. Without cols right has one row, or extra is given."""
    on = same_group(cols, prefix, facts)
    if extra is not None:
        on = on & extra if cols else extra
    if not cols and extra is None:
        return left.join(F.broadcast(right), how="left" if how == "left" else "cross") if how != "left_semi" else left
    joined = left.join(right, on, how)
    return joined.drop(*[prefix + c for c in cols])


def _fields(df: DataFrame, key: OrderKey, flip: bool) -> list[Column]:
    """Columns whose ascending order is the key's; flip: the whole token is read in descending order instead."""
    c, kind = F.col(key.col), df.schema[key.col].dataType
    asc = key.asc != flip
    lead = key.nulls_lead != flip
    null = [c.isNull() if not lead else c.isNotNull()] if df.schema[key.col].nullable else []
    if asc:
        return [*null, c]
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        return [*null, ~F.isnan(c), -c]
    if isinstance(kind, (T.NumericType,)):
        return [*null, -c]
    if isinstance(kind, T.DateType):
        return [*null, -F.unix_date(c)]
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        return [*null, -F.expr(f"unix_micros(cast(`{key.col}` as timestamp))")]
    raise Unsupported(f"no ascending token for {key.col} {kind.simpleString()} in descending order among ascending keys")


def sort_token(df: DataFrame, keys: Sequence[OrderKey]) -> tuple[Column, bool]:
    """(token, largest): rows order by token, ascending, or descending if largest."""
    flip = bool(keys) and all(not k.asc for k in keys)
    return F.struct(*[f.alias(f"k{i}") for i, f in enumerate(x for k in keys for x in _fields(df, k, flip))]), flip


def before(first: Column, second: Column, largest: bool, strict: bool = False) -> Column:
    """first stands before second in the order (or beside it, unless strict)."""
    if largest:
        return first > second if strict else first >= second
    return first < second if strict else first <= second


def order_columns(keys: Sequence[OrderKey]) -> list[Column]:
    pick = {(True, True): Column.asc_nulls_first, (True, False): Column.asc_nulls_last, (False, True): Column.desc_nulls_first, (False, False): Column.desc_nulls_last}
    return [pick[k.asc, k.nulls_lead](F.col(k.col)) for k in keys]
