"""Facts about a source: declared, measured exactly, or refuted by a sketch; and the counts that costs are made of."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .spec import NestedWindowQuery, TableFacts


def is_key(df: DataFrame, cols) -> bool:
    """Exact: one shuffle of the columns."""
    return df.groupBy(*cols).count().where("count > 1").isEmpty()


def non_null(df: DataFrame, cols) -> frozenset[str]:
    row = df.agg(*[F.count_if(F.col(c).isNull()).alias(c) for c in cols]).first()
    return frozenset(c for c in cols if row[c] == 0)


def refuted_key(df: DataFrame, cols, error: float = 0.01) -> bool:
    """True if a distinct-count sketch shows clearly fewer values than rows; False proves nothing."""
    row = df.agg(F.count("*").alias("n"), F.approx_count_distinct(F.struct(*cols), error).alias("d")).first()
    return row["d"] < row["n"] * (1 - 4 * error)


def measured(df: DataFrame, key_cols=(), null_cols=(), expensive: bool = False) -> TableFacts:
    keys = tuple(frozenset(k) for k in key_cols if is_key(df, k))
    return TableFacts(keys, non_null(df, null_cols) if null_cols else frozenset(), expensive)


@dataclass(frozen=True)
class Stats:
    """n rows of width bytes in d groups, the largest of g rows; p rows pass the carried condition, in d_p groups of n_p rows."""

    n: int
    d: int
    g: int
    p: int
    d_p: int
    n_p: int
    pairs: int
    width: int = 64
    key_width: int = 16
    tasks: int = 8
    broadcast_limit: int = 10 << 20


def collect_stats(q: NestedWindowQuery, tasks: int | None = None, width: int | None = None) -> Stats:
    """One aggregate by group with map-side partials, then sums over it; nothing but the sums reaches the driver.

    The number of tasks and the size up to which Spark broadcasts are the session's.
    """
    spark = q.source.sparkSession
    tasks = tasks or spark.sparkContext.defaultParallelism
    limit = max(0, spark._jsparkSession.sessionState().conf().autoBroadcastJoinThreshold())
    groups = list(q.item.partition_by)
    passed = F.expr(q.carried) if q.carried else F.lit(True)
    by_group = q.source.groupBy(*groups).agg(F.count("*").alias("n"), F.count_if(passed).alias("p"))
    r = by_group.agg(
        F.sum("n").alias("n"), F.count("*").alias("d"), F.max("n").alias("g"), F.sum("p").alias("p"), F.count_if(F.col("p") > 0).alias("d_p"),
        F.sum(F.when(F.col("p") > 0, F.col("n"))).alias("n_p"), F.sum(F.col("p") * F.col("n").cast("decimal(38,0)")).alias("pairs"),
    ).first()
    size = {"string": 100, "double": 8, "bigint": 8, "int": 4}
    wide = width or sum(size.get(t, 8) for c, t in q.source.dtypes if c in q.carry) + 8
    return Stats(*(int(r[k] or 0) for k in ("n", "d", "g", "p", "d_p", "n_p", "pairs")), width=wide, key_width=8 * (len(groups) + len(q.item.order_by)) + 8, tasks=tasks, broadcast_limit=limit)
