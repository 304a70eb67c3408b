"""Greatest-per-group queries without a window over the rows: extreme, N-th value, and top values by key or by row."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.nullsafe import before, null_safe_join, renamed, sort_token
from ..plans.legality import require
from ..plans.spec import NestedWindowQuery, RankTest
from .nth import bounded_nth
from .windows import finish, with_rank


def _carried(df: DataFrame, q: NestedWindowQuery) -> DataFrame:
    return df.where(q.carried) if q.carried else df


def _end(df: DataFrame, q: NestedWindowQuery) -> DataFrame:
    """Puts the rank back where it is asked for: before carried conditions, which would break its prefix."""
    if q.keep_rank:
        df = with_rank(q, df)
    return finish(_carried(df, q) if q.keep_rank else df, q)


def _start(q: NestedWindowQuery) -> DataFrame:
    return q.source if q.keep_rank else _carried(q.source, q)


def group_extreme(q: NestedWindowQuery, null_aware: str | None = None, counted: int | None = None) -> DataFrame:
    """rank = 1: the least order value of each group, joined back.

    null_aware "plain": MIN or MAX, for an order column without NULL or with NULLs last. "count": MIN or MAX and a count of NULLs, for
    NULLs first (hash aggregation both). "peel": several order columns without NULL, one after the other by hash aggregation.
    "struct": the least token, for any keys.
    counted: the number of groups, where the caller has counted them. Spark takes a large source's aggregate for large too and would move all
    rows to meet it; ends that fit the session's limit are broadcast instead.
    """
    require("group_extreme", q)
    item, key = q.item, q.item.order_by[0]
    groups = list(item.partition_by)
    if null_aware is None:
        if len(item.order_by) > 1:
            solid = all(k.col in q.facts.non_null and not isinstance(q.source.schema[k.col].dataType, T.StringType) for k in item.order_by)
            null_aware = "peel" if solid else "struct"
        else:
            null_aware = "plain" if key.col in q.facts.non_null or not key.nulls_lead else "count"
    best = F.min if key.asc else F.max
    left = _start(q)
    if null_aware == "peel":
        names = [f"_end{n}" for n in range(len(item.order_by))]
        narrow = q.source.select(*dict.fromkeys([*groups, *(k.col for k in item.order_by)]))
        ends = None
        for n, k in enumerate(item.order_by):
            rest, so_far = narrow, names[:n]
            if ends is not None:
                at = reduce(lambda a, b: a & b, [F.col(o.col) == F.col(e) for o, e in zip(item.order_by, so_far)])
                rest = null_safe_join(narrow, ends.select(*renamed(ends, groups, "_g_"), *so_far), groups, "_g_", q.facts, extra=at)
            ends = rest.groupBy(*groups, *so_far).agg((F.min if k.asc else F.max)(k.col).alias(names[n]))
        match = reduce(lambda a, b: a & b, [F.col(k.col) == F.col(e) for k, e in zip(item.order_by, names)])
        ends = ends.withColumn("_end", F.lit(None))
    elif null_aware == "struct":
        token, largest = sort_token(q.source, item.order_by)
        ends = q.source.groupBy(*groups).agg((F.max if largest else F.min)(token).alias("_end"))
        match = token == F.col("_end")
    else:
        value = F.col(key.col)
        aggs = [best(value).alias("_end")]
        if null_aware == "count":
            aggs.append((F.count("*") - F.count(value)).alias("_nulls"))
        ends = q.source.groupBy(*groups).agg(*aggs)
        if null_aware == "count":
            ends = ends.withColumn("_end", F.when(F.col("_nulls") == 0, F.col("_end"))).drop("_nulls")
        match = value == F.col("_end") if key.col in q.facts.non_null else value.eqNullSafe(F.col("_end"))
    ends = ends.select(*renamed(ends, groups, "_g_"), *[c for c in ends.columns if c.startswith("_end")])
    limit = max(0, q.source.sparkSession._jsparkSession.sessionState().conf().autoBroadcastJoinThreshold())
    if counted is not None and counted * 8 * len(ends.columns) <= limit:
        ends = F.broadcast(ends)
    if not groups:
        # One row.
        joined = left.join(F.broadcast(ends), match)
    else:
        joined = null_safe_join(left, ends, groups, "_g_", q.facts, extra=match)
    return _end(joined.drop(*[c for c in ends.columns if c.startswith("_end")]), q)


def group_argmin(q: NestedWindowQuery) -> DataFrame:
    """rank = 1 over a key: one pass of min_by, no join.

    For one order column without NULL each column has a min_by of its own over that column (a key makes them agree), which hashes where
    columns are primitive; without conditions on other columns just the carried ones. Else whole rows by the least token.
    """
    require("group_argmin", q)
    item = q.item
    groups, key = list(item.partition_by), item.order_by[0]
    if len(item.order_by) == 1 and key.col in q.facts.non_null:
        pick = F.min_by if key.asc else F.max_by
        cols = q.source.columns if q.carried or q.mixed or q.keep_rank else list(dict.fromkeys([*q.carry, *groups]))
        best = q.source.groupBy(*groups).agg(*[((F.min if key.asc else F.max)(c) if c == key.col else pick(c, key.col)).alias(c) for c in cols if c not in groups], F.count("*").alias("_rows"))
        return _end(_carried(best.where("_rows > 0").drop("_rows"), q), q.but(carried=None))
    token, largest = sort_token(q.source, item.order_by)
    pick = F.max_by if largest else F.min_by
    best = q.source.groupBy(*groups).agg(pick(F.struct(*[F.col(c) for c in q.source.columns]), token).alias("_row"))
    return _end(_carried(best.where("_row is not null").select("_row.*"), q), q.but(carried=None))


def passes(test: RankTest, func: str, token: Column, largest: bool) -> Column:
    """Whether a row of order token `token` passes, given `vals`: its group's first tokens in order."""
    size, at = F.size("vals"), lambda k: F.get("vals", F.lit(k - 1))
    if test.n < 1 or (test.op == "<" and test.n == 1):
        return F.lit(False)
    if test.op == "<":
        n = test.n - 1
        return (size < n) | before(token, at(n), largest)
    hit = (size >= test.n) & (token == at(test.n))
    if func == "dense_rank" or test.n == 1:
        return hit
    return hit & (at(test.n - 1) != at(test.n))


def _needed(test: RankTest) -> int:
    return max(1, test.n - 1 if test.op == "<" else test.n)


def group_nth(q: NestedWindowQuery, impl: str = "topk") -> DataFrame:
    """Any rank test: the N-th token of each group from one bounded aggregate, joined back."""
    require("group_nth", q)
    item = q.item
    groups = list(item.partition_by)
    token, largest = sort_token(q.source, item.order_by)
    solid = len(item.order_by) == 1 and item.order_by[0].col in q.facts.non_null
    if solid:
        token, largest = F.col(item.order_by[0].col), not item.order_by[0].asc
    vals = bounded_nth(q.source, groups, token, _needed(q.test), item.func == "dense_rank", largest, impl, solid)
    vals = vals.select(*renamed(vals, groups, "_g_"), "vals")
    left = _start(q)
    joined = null_safe_join(left, vals, groups, "_g_", q.facts) if groups else left.join(F.broadcast(vals))
    return _end(joined.where(passes(q.test, item.func, token, largest)).drop("vals"), q)


def key_topn(q: NestedWindowQuery, impl: str = "group_limit") -> DataFrame:
    """Any rank test: for each group its first values in order, a row a value with its rank; rows meet those that pass by group and value.

    impl "lateral" asks Spark for the correlated top values of each distinct group, to compare plans; "group_limit" ranks narrow rows, which
    Spark cuts to N a group before the shuffle.
    """
    require("key_topn", q)
    item = q.item
    groups = list(item.partition_by)
    token, largest = sort_token(q.source, item.order_by)
    narrow = q.source.select(*groups, token.alias("_tok"))
    if item.func == "dense_rank":
        narrow = narrow.distinct()
    n = _needed(q.test)
    w = Window.partitionBy(*groups).orderBy(F.col("_tok").desc() if largest else F.col("_tok").asc())
    if impl == "lateral":
        top = _lateral(q.source.select(*groups).distinct() if groups else q.source.sparkSession.range(1).select(F.lit(1).alias("_one")), narrow, groups, n, largest)
        top = top.select(*groups, "_tok").withColumn("_nth", F.row_number().over(w))
    else:
        top = narrow.withColumn("_nth", F.row_number().over(w)).where(F.col("_nth") <= n)
    # Of equal values the first place is their rank.
    marks = top.groupBy(*groups, "_tok").agg(F.min("_nth").alias("_rank")).where(_rank_passes(q.test))
    marks = marks.select(*renamed(marks, groups, "_g_"), F.col("_tok").alias("_val"))
    left = _start(q).withColumn("_own", token)
    met = F.col("_own") == F.col("_val")
    joined = null_safe_join(left, marks, groups, "_g_", q.facts, extra=met) if groups else left.join(marks, met)
    return _end(joined.drop("_own", "_val"), q)


def _rank_passes(test: RankTest) -> Column:
    if test.n < 1 or (test.op == "<" and test.n == 1):
        return F.lit(False)
    return F.col("_rank") < test.n if test.op == "<" else F.col("_rank") == test.n


def _lateral(left: DataFrame, narrow: DataFrame, groups: list[str], n: int, largest: bool) -> DataFrame:
    spark = left.sparkSession
    on = " AND ".join(f"peer.{g} <=> own.{g}" for g in groups) or "true"
    return spark.sql(
        f"SELECT own.*, t._tok FROM {{left}} own, LATERAL (SELECT peer._tok FROM {{narrow}} peer WHERE {on} ORDER BY peer._tok {'DESC' if largest else 'ASC'} LIMIT {n}) t",
        left=left, narrow=narrow,
    )


def row_topn(q: NestedWindowQuery) -> DataFrame:
    """Any rank test: for every row its group's first values anew; deliberately not shared between rows of a group."""
    require("row_topn", q)
    item = q.item
    groups = list(item.partition_by)
    token, largest = sort_token(q.source, item.order_by)
    narrow = q.source.select(*groups, token.alias("_tok"))
    if item.func == "dense_rank":
        narrow = narrow.distinct()
    left = _start(q)
    numbered = left.withColumn("_own", token)
    spark = left.sparkSession
    on = " AND ".join(f"peer.{g} <=> own.{g}" for g in groups) or "true"
    rows = spark.sql(
        f"SELECT own.*, t.vals FROM {{left}} own, LATERAL (SELECT collect_list(struct(s._tok)) AS vals FROM (SELECT peer._tok FROM {{narrow}} peer WHERE {on} ORDER BY peer._tok {'DESC' if largest else 'ASC'} LIMIT {_needed(q.test)}) s) t",
        left=numbered, narrow=narrow,
    )
    rows = rows.withColumn("vals", F.transform(F.sort_array("vals", asc=not largest), lambda x: x["_tok"]))
    return _end(rows.where(passes(q.test, item.func, F.col("_own"), largest)).drop("vals", "_own"), q)
