"""SQL text of a query in its window form or as a self-join, in a dialect that Spark and DuckDB both run."""

from __future__ import annotations

import re

from ..operators.windows import function_sql, over_sql
from .legality import require
from .spec import NestedWindowQuery, RankTest, Unsupported


def window_sql(alpha: str, q: NestedWindowQuery) -> str:
    """alpha: the source's SQL text. Window values come as BIGINT where they count or rank."""
    shown = []
    for i in q.items:
        value = f"{function_sql(i)} {over_sql(i)}"
        shown.append(f"{'CAST(' + value + ' AS BIGINT)' if i.func not in ('min', 'max', 'avg', 'percent_rank', 'cume_dist') else value} AS {i.alias}")
    conds = [c for c in (q.carried, f"{q.item.alias} {q.test.op} {q.test.n}" if q.test else None, q.mixed) if c]
    inner = f"SELECT {', '.join([*q.carry, *shown])} FROM ({alpha}) alpha"
    return f"SELECT {', '.join(q.outputs)} FROM ({inner}) t" + (f" WHERE {' AND '.join(f'({c})' for c in conds)}" if conds else "")


def to_sql(alpha: str, q: NestedWindowQuery, strategy: str) -> str:
    """The self-join of a chosen shape as text. NULL-safe comparisons are written IS NOT DISTINCT FROM."""
    i = q.item
    same = " AND ".join(f"a2.{b} IS NOT DISTINCT FROM a1.{b}" for b in i.partition_by) or "true"
    outer = f" WHERE {q.carried}" if q.carried else ""
    cols = ", ".join(f"a1.{c}" for c in q.carry)
    if strategy == "sort_window":
        return window_sql(alpha, q)
    require(strategy, q)
    if strategy == "peer_agg":
        if len(q.items) > 1 or i.frame or len(i.order_by) > 1:
            raise Unsupported("text is written for one value, one order column and no explicit frame")
        on = same
        strict = i.func in ("rank", "dense_rank", "row_number")
        for k in i.order_by:
            op = ("<" if k.asc else ">") + ("" if strict else "=")
            first = f"(a2.{k.col} IS NULL AND a1.{k.col} IS NOT NULL)" if k.nulls_lead else f"(a1.{k.col} IS NULL AND a2.{k.col} IS NOT NULL)"
            both = "" if strict else f" OR (a1.{k.col} IS NULL AND a2.{k.col} IS NULL)"
            on += f" AND (a2.{k.col} {op} a1.{k.col} OR {first}{both})"
        what = {"rank": "count(*) + 1", "row_number": "count(*) + 1", "dense_rank": f"count(DISTINCT a2.{i.order_by[0].col if i.order_by else 0}) + max(CASE WHEN a2.{i.order_by[0].col if i.order_by else 0} IS NULL THEN 1 ELSE 0 END) + 1"}.get(i.func) or re.sub(r"\((DISTINCT )?(\w+)\)", r"(\1a2.\2)", function_sql(i))
        what = f"coalesce({what}, 1)" if i.func == "dense_rank" else what
        inner = f"SELECT {cols}, (SELECT {what} FROM ({alpha}) a2 WHERE {on}) AS {i.alias} FROM (SELECT * FROM ({alpha}) x{outer}) a1"
        conds = [c for c in (f"{i.alias} {q.test.op} {q.test.n}" if q.test else None, q.mixed) if c]
        return f"SELECT {', '.join(q.outputs)} FROM ({inner}) t" + (f" WHERE {' AND '.join(conds)}" if conds else "")
    if strategy == "group_extreme":
        k = i.order_by[0]
        if k.nulls_lead and k.col not in q.facts.non_null:
            raise Unsupported("plain MIN or MAX passes over NULLs that lead")
        ends = f"SELECT {''.join(b + ', ' for b in i.partition_by)}{'min' if k.asc else 'max'}({k.col}) AS ext FROM ({alpha}) x{' GROUP BY ' + ', '.join(i.partition_by) if i.partition_by else ''}"
        return f"SELECT {cols} FROM (SELECT * FROM ({alpha}) y{outer}) a1 JOIN ({ends}) a2 ON {same} AND a1.{k.col} IS NOT DISTINCT FROM a2.ext"
    if strategy in ("key_topn", "group_nth"):
        return _ranked_sql(alpha, q, strategy, cols, outer)
    raise Unsupported(f"no text for {strategy}")


def _ranked_sql(alpha: str, q: NestedWindowQuery, strategy: str, cols: str, outer: str) -> str:
    """Top values a group: a row a value met by equality (key_topn), or the values at the two places that decide, met by comparison."""
    i, t = q.item, q.test
    if q.keep_rank or q.mixed:
        raise Unsupported("text is written without ranks put back and mixed conditions")
    keys = [k.col for k in i.order_by]
    names = list(dict.fromkeys([*i.partition_by, *keys]))
    order = ", ".join(f"{k.col} {'ASC' if k.asc else 'DESC'} NULLS {'FIRST' if k.nulls_lead else 'LAST'}" for k in i.order_by)
    over = f"(PARTITION BY {', '.join(i.partition_by)} ORDER BY {order})" if i.partition_by else f"(ORDER BY {order})"
    distinct = "DISTINCT " if i.func == "dense_rank" else ""
    places = f"SELECT *, row_number() OVER {over} AS k FROM (SELECT {distinct}{', '.join(names)} FROM ({alpha}) y) z"
    meets = lambda of: " AND ".join(f"a1.{c} IS NOT DISTINCT FROM m.{c}" for c in of) or "true"
    left = f"(SELECT * FROM ({alpha}) x{outer}) a1"
    if strategy == "key_topn":
        marks = f"SELECT {', '.join(names)} FROM ({places}) p GROUP BY {', '.join(names)} HAVING min(k) {t.op} {t.n}"
        return f"SELECT {cols} FROM {left} JOIN ({marks}) m ON {meets(names)}"
    if len(keys) > 1 or (i.order_by[0].col not in q.facts.non_null):
        raise Unsupported("text by places is written for one order column without NULL")
    k, groups = i.order_by[0], "".join(f"{c}, " for c in i.partition_by)
    by_ = f" GROUP BY {', '.join(i.partition_by)}" if i.partition_by else ""
    at = lambda n: f"max(CASE WHEN k = {n} THEN {k.col} END)"
    ends = f"SELECT {groups}{at(t.n)} AS here, {at(t.n - 1)} AS before FROM ({places}) p WHERE k <= {t.n}{by_}"
    if t.op == "<":
        test = f"(m.before IS NULL OR a1.{k.col} {'<=' if k.asc else '>='} m.before)" if t.n > 1 else "false"
    else:
        test = f"a1.{k.col} = m.here AND (m.before IS NULL OR m.before <> m.here)"
    return f"SELECT {cols} FROM {left} JOIN ({ends}) m ON {meets(i.partition_by)} AND {test}"


#: Functions that the census counts.
CENSUS = ("rank", "dense_rank", "row_number", "ntile", "percent_rank", "cume_dist", "lead", "lag", "min", "max", "avg", "sum", "count", "first_value", "last_value", "nth_value")


def usage_census(df, text_col: str, year_col: str):
    """By year: texts, those with a window function in per cent; by year and function: uses. Columns year, func, n, pct."""
    from pyspark.sql import functions as F

    found = df.select(F.col(year_col).alias("year"), F.expr(f"regexp_extract_all(lower({text_col}), '([a-z_]+)\\\\s*\\\\([^()]*\\\\)\\\\s*over\\\\s*\\\\(', 1)").alias("used"))
    total = found.groupBy("year").agg(F.lit("any").alias("func"), F.count_if(F.size("used") > 0).alias("n"), F.round(100.0 * F.count_if(F.size("used") > 0) / F.count("*"), 2).alias("pct"))
    each = found.select("year", F.explode("used").alias("func")).where(F.col("func").isin(*CENSUS)).groupBy("year", "func").agg(F.count("*").alias("n"), F.lit(None).cast("double").alias("pct"))
    return total.unionByName(each)


def parsed_test(text: str, alias: str) -> RankTest | None:
    m = re.fullmatch(rf"\s*{alias}\s*(=|<=|<)\s*(\d+)\s*", text)
    return m and (RankTest("<", int(m[2]) + 1) if m[1] == "<=" else RankTest(m[1], int(m[2])))
