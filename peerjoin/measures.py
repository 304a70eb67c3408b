"""Measures of the experiments: best-of times, ratios, box statistics, curves, capped shares, policies, wrong choices.

Tables of timings have a row for each test: its settings, t_lin, t_sj (seconds), capped (either run hit the time limit),
and for the cost study est_lin, est_sj. All measures are DataFrame aggregates, so studies of any size can be summed.
"""

from __future__ import annotations

import threading
import time
import uuid
from collections import Counter
from collections.abc import Callable, Iterable, Iterator, Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def timed(fn: Callable[[], DataFrame], limit_s: float) -> tuple[float, bool]:
    """(seconds of one run into the noop sink, whether it was stopped at the limit). Jobs that fn runs to make its plan count."""
    context, group = SparkSession.active().sparkContext, f"timed-{uuid.uuid4().hex}"
    context.setJobGroup(group, "timed run", interruptOnCancel=True)
    ended = threading.Event()

    def stop() -> None:
        late = min(limit_s, threading.TIMEOUT_MAX)
        while not ended.wait(late):  # again and again: a job that starts only after the limit is not met by one call
            context.cancelJobGroup(group)
            late = 0.1

    threading.Thread(target=stop, daemon=True).start()
    began = time.perf_counter()
    try:
        fn().write.format("noop").mode("overwrite").save()
    except Exception:
        if time.perf_counter() - began < limit_s:
            raise
        return limit_s, True
    finally:
        ended.set()
        context.setLocalProperty("spark.jobGroup.id", None)
    return time.perf_counter() - began, False


def best_of(fn: Callable[[], DataFrame], runs: int = 3, limit_s: float = 300) -> tuple[float, bool]:
    """(least time of `runs` runs, whether one was stopped at the limit)."""
    best = float("inf")
    for _ in range(runs):
        took, stopped = timed(fn, limit_s)
        if stopped:
            return limit_s, True
        best = min(best, took)
    return best, False


#: Operators that only pass a plan on.
_WRAPPERS = ("AdaptiveSparkPlan", "ResultQueryStage", "ShuffleQueryStage", "BroadcastQueryStage", "TableCacheQueryStage", "WholeStageCodegen", "InputAdapter", "AQEShuffleRead")


def _operators(node) -> Iterator:
    """Physical operators below a node (by the JVM gateway of a classic session), a reused exchange once."""
    name = node.nodeName().split(" ")[0]
    if name == "AdaptiveSparkPlan":
        yield from _operators(node.executedPlan())
    elif name.endswith("QueryStage"):
        yield from _operators(node.plan())
    else:
        yield node
        if name != "ReusedExchange":
            below = node.children()
            for k in range(below.size()):
                yield from _operators(below.apply(k))


def _counts(nodes: Iterable) -> dict[str, int]:
    names = Counter(n.nodeName().split(" ")[0] for n in nodes)
    return {k: v for k, v in sorted(names.items()) if not k.startswith(_WRAPPERS)}


def plan_shape(df: DataFrame) -> dict[str, int]:
    """Operators of the physical plan and their numbers, before any run."""
    return _counts(_operators(df._jdf.queryExecution().executedPlan()))


def counters(df: DataFrame) -> dict:
    """Runs df and reads the engine's own counters: rows out, rows and bytes shuffled, bytes spilled and broadcast, operators as they ran."""
    run = df._jdf.queryExecution()
    rows = run.toRdd().count()
    nodes = list(_operators(run.executedPlan()))

    def total(*names: str) -> int:
        return sum(max(0, m.get().value()) for n in nodes for name in names if (m := n.metrics().get(name)).isDefined())

    broadcast = sum(max(0, n.metrics().apply("dataSize").value()) for n in nodes if n.nodeName() == "BroadcastExchange")
    return {"rows": rows, "shuffled_rows": total("shuffleRecordsWritten"), "shuffled_bytes": total("shuffleBytesWritten"), "spilled_bytes": total("spillSize"), "broadcast_bytes": broadcast, "operators": _counts(nodes)}


def with_ratio(t: DataFrame) -> DataFrame:
    """ratio over 1: the join wins."""
    return t.withColumn("ratio", F.col("t_lin") / F.col("t_sj"))


def box_stats(t: DataFrame, by: Sequence[str], value: str = "ratio") -> DataFrame:
    q = lambda p, name: F.percentile(value, F.lit(p)).alias(name)
    return t.groupBy(*by).agg(F.min(value).alias("low"), q(0.25, "q1"), q(0.5, "mid"), q(0.75, "q3"), F.max(value).alias("high"), F.count("*").alias("n"))


def curve(t: DataFrame, x: str, by: Sequence[str] = (), value: str = "ratio") -> DataFrame:
    return t.groupBy(*by, x).agg(F.avg(value).alias("mean"), F.count("*").alias("n"))


def timeout_pct(t: DataFrame, by: Sequence[str]) -> DataFrame:
    return t.groupBy(*by).agg(F.round(100 * F.count_if("capped") / F.count("*"), 1).alias("pct"))


def _picked(est_lin: Column, est_sj: Column) -> Column:
    return F.when(est_sj < est_lin, "selfjoin").otherwise("linear")


def policy_table(t: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """Of tests that no cap cut short: mean times of each policy, shares of wrong choices, and their ratios."""
    t = with_ratio(t.where("not capped")).withColumn("picked", _picked(F.col("est_lin"), F.col("est_sj")))
    wrong_lin = (F.col("picked") == "linear") & (F.col("t_sj") < F.col("t_lin"))
    wrong_sj = (F.col("picked") == "selfjoin") & (F.col("t_sj") > F.col("t_lin"))
    cost = F.when(F.col("picked") == "linear", F.col("t_lin")).otherwise(F.col("t_sj"))
    share = lambda c: F.round(100 * F.count_if(c) / F.count("*"), 2)
    return t.groupBy(*by).agg(
        F.avg("t_lin").alias("linear"), F.avg("t_sj").alias("selfjoin"), F.avg(F.least("t_lin", "t_sj")).alias("optimum"), F.avg(cost).alias("cost"),
        F.count("*").alias("tests"), share(wrong_lin).alias("wrong_linear_pct"), share(wrong_sj).alias("wrong_selfjoin_pct"),
        F.avg(F.when(wrong_sj, F.col("ratio"))).alias("wrong_ratio_mean"), F.min(F.when(wrong_sj, F.col("ratio"))).alias("wrong_ratio_least"),
        F.round(100 * (1 - F.avg(cost) / F.avg("t_lin")), 1).alias("saved_pct"),
    )


def settings_of(df: DataFrame, group: str, condition: str | None = None) -> DataFrame:
    """distinct_pct and selectivity_pct of a source, exactly."""
    return df.agg(F.round(100 * F.count_distinct(group) / F.count("*"), 4).alias("distinct_pct"), F.round(100 * F.count_if(F.expr(condition or "true")) / F.count("*"), 4).alias("selectivity_pct"))


def differences(a: DataFrame, b: DataFrame) -> int:
    """Rows that one of two results has more often than the other; 0 means equal."""
    return a.exceptAll(b).count() + b.exceptAll(a).count()


def assert_same(a: DataFrame, b: DataFrame) -> None:
    if n := differences(a, b):
        raise AssertionError(f"{n} rows differ")
