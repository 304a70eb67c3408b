"""Joins that Spark has no operator for: as-of, binned range and interval."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, key: str, ts: str, value: str, alias: str) -> DataFrame:
    """left with right's value at the last time at or before the row's own, by key. One sort of the union of both, no pairs."""
    a = left.withColumns({"_side": F.lit(1), "_found": F.lit(None).cast(right.schema[value].dataType)})
    b = right.select(F.col(key), F.col(ts), F.lit(0).alias("_side"), F.col(value).alias("_found"))
    w = Window.partitionBy(key).orderBy(ts, "_side").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b, allowMissingColumns=True)
    return both.withColumn(alias, F.last("_found", ignorenulls=True).over(w)).where("_side = 1").drop("_side", "_found")


def range_join(left: DataFrame, right: DataFrame, on: list[str], left_at: Column, right_at: Column, width: float) -> DataFrame:
    """Pairs of equal `on` whose places differ by `width` at most. Bins of that width: a row meets its own bin and both beside it.

    right's columns other than `on` must have names of their own; left_at and right_at are numeric.
    """
    bins = F.floor(left_at / width)
    a = left.withColumns({"_at": left_at, "_bin": F.explode(F.array(bins - 1, bins, bins + 1))})
    b = right.withColumns({"_other": right_at, "_bin": F.floor(right_at / width)})
    return a.join(b, [*on, "_bin"]).where(F.abs(F.col("_at") - F.col("_other")) <= width).drop("_bin", "_at", "_other")
