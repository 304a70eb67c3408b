"""Named queries and the SQL that each must equal."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.peers import blocked_prefix_agg, peer_agg, rows_frame_join
from ..operators.ranks import group_nth, key_topn
from ..operators.windows import reapply_order
from ..plans.choose import RUN, choose
from ..plans.legality import refusal
from ..plans.spec import NestedWindowQuery, TableFacts, WindowItem, nested
from ..plans.recognize import recognize_sql
from ..plans.sqltext import to_sql, window_sql
from ..sources.tables import load, plain_sql, tables_in, view

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    if name in QUERIES:
        raise ValueError(f"{name} is registered twice")
    QUERIES[name] = query
    if sql:
        ORACLES[name] = plain_sql(sql)


def settled(df: DataFrame, items: tuple[WindowItem, ...]) -> DataFrame:
    """Counts, ranks and whole-number sums as long; means rounded as in settled_sql."""
    for i in items:
        if i.alias in df.columns:
            if i.func in ("avg", "percent_rank", "cume_dist"):
                df = df.withColumn(i.alias, F.round(F.col(i.alias).cast("double"), 4))
            elif i.func not in ("min", "max"):
                df = df.withColumn(i.alias, F.col(i.alias).cast("long"))
    return df


def settled_sql(sql: str, q: NestedWindowQuery) -> str:
    cols = [f"round(CAST({c} AS DOUBLE), 4) AS {c}" if any(i.alias == c and i.func in ("avg", "percent_rank", "cume_dist") for i in q.items) else c for c in q.outputs]
    return f"SELECT {', '.join(cols)} FROM ({sql}) settled"


IMPLEMENTATIONS: dict[str, Callable[[NestedWindowQuery], DataFrame]] = {
    **RUN,
    "peer_agg_row_join": partial(peer_agg, impl="row_join"),
    "peer_agg_lateral": partial(peer_agg, impl="lateral"),
    "key_topn_lateral": partial(key_topn, impl="lateral"),
    "group_nth_sql": partial(group_nth, impl="sql"),
}


def add_nested(name: str, alpha: str, carry, items, outer: str | None, strategies, facts: TableFacts | None = None, keep_rank: bool = False, more: dict | None = None) -> None:
    """One query for each strategy, named name_strategy, all against one window-form oracle over the source's text."""
    items = (items,) if isinstance(items, WindowItem) else tuple(items)
    spec = lambda spark, folder: nested(view(spark, folder, alpha), carry, items, outer, facts, keep_rank)
    shape = nested(None, carry, items, outer, facts, keep_rank)
    oracle = settled_sql(window_sql(alpha, shape), shape)
    for s in strategies:
        run = (more or {}).get(s) or IMPLEMENTATIONS[s]
        add(f"{name}_{s}", lambda spark, folder, run=run: settled(run(spec(spark, folder)), items), oracle)


def add_choice(name: str, alpha: str, carry, item: WindowItem, outer: str, policy: str, facts: TableFacts | None = None) -> None:
    shape = nested(None, carry, item, outer, facts)

    def query(spark: SparkSession, folder: str) -> DataFrame:
        q = nested(view(spark, folder, alpha), carry, item, outer, facts)
        return settled(RUN[choose(q, policy)](q), (item,))

    add(name, query, settled_sql(window_sql(alpha, shape), shape))


def add_text(name: str, alpha: str, carry, item: WindowItem, outer: str | None, strategies, facts: TableFacts | None = None) -> None:
    """The self-join that to_sql writes, run as SQL text."""
    shape = nested(None, carry, item, outer, facts)
    for s in strategies:
        text = to_sql(alpha, shape, s)
        add(f"{name}_{s}", lambda spark, folder, text=text: settled(view(spark, folder, text), (item,)), settled_sql(window_sql(alpha, shape), shape))


def add_recognized(name: str, text: str, strategies, facts: TableFacts | None = None) -> None:
    """SQL text read by recognize_sql and run by each strategy, against the text itself."""
    for s in strategies:

        def query(spark: SparkSession, folder: str, run=RUN[s]) -> DataFrame:
            q = recognize_sql(spark, text, facts, **{t: load(spark, folder, t) for t in tables_in(text)})
            return settled(reapply_order(q, run) if q.final_order else run(q), q.items)

        add(f"{name}_{s}", query, text)


__all__ = ["IMPLEMENTATIONS", "ORACLES", "QUERIES", "add", "add_choice", "add_nested", "add_recognized", "add_text", "blocked_prefix_agg", "refusal", "rows_frame_join", "settled", "settled_sql"]
