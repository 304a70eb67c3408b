"""Streaming forms over files of events: time windows, late rows, repeats, extremes, top values by key, interval joins.

A stream can't take windows over rows, so greatest-per-group queries run in their aggregate form; late rows can only move
an extreme further out, so update mode sends corrections.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources.tables import shared_folder

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, files_a_batch: int = 1) -> DataFrame:
    """folder: of Parquet files; the event time comes as a timestamp, as watermarks need."""
    raw = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files_a_batch).parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(stream: DataFrame, width: str, late: str) -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(stream: DataFrame, width: str, step: str, late: str) -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", width, step).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(stream: DataFrame, gap: str, late: str) -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def deduplicated(stream: DataFrame, late: str) -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def extremes(stream: DataFrame) -> DataFrame:
    """The greatest value of each event type, kept up to date: state of one row a key."""
    return stream.groupBy("event_type").agg(F.max("value").alias("top"), F.count("*").alias("n"))


def top_values(stream: DataFrame, n: int) -> DataFrame:
    """The n greatest values of each event type so far: state of n numbers a key."""
    import pandas as pd

    def keep(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        top = list(state.get[0]) if state.exists else []
        for b in batches:
            top = sorted([*top, *b["value"].tolist()], reverse=True)[:n]
        state.update((top,))
        yield pd.DataFrame({"event_type": [key[0]] * len(top), "place": range(1, len(top) + 1), "value": top})

    return stream.select("event_type", "value").groupBy("event_type").applyInPandasWithState(keep, "event_type string, place int, value double", "top array<double>", "update", "NoTimeout")


def followed(stream: DataFrame, first: str, then: str, within: str, late: str) -> DataFrame:
    """Pairs of a user's events where one of kind `then` follows one of kind `first` in time; both sides' state ends with the watermark."""
    a = stream.where(F.col("event_type") == first).select(F.col("event_id").alias("first_id"), F.col("user_id").alias("u1"), F.col("ts").alias("t1")).withWatermark("t1", late)
    b = stream.where(F.col("event_type") == then).select(F.col("event_id").alias("then_id"), F.col("user_id").alias("u2"), F.col("ts").alias("t2")).withWatermark("t2", late)
    return a.join(b, F.expr(f"u1 = u2 AND t2 > t1 AND t2 <= t1 + INTERVAL {within}")).select("first_id", "then_id")


def enriched(stream: DataFrame, static: DataFrame, key: str) -> DataFrame:
    return stream.join(static, key)


def run_to_end(stream: DataFrame, mode: str, keys: list[str] | None = None, order: str | None = None) -> DataFrame:
    """All that a stream gives for the files there are, as a table: written by batches into the shared folder. With keys, the
    last batch's row for each key (update mode)."""
    spark = stream.sparkSession
    out, marks = shared_folder(spark, "stream"), shared_folder(spark, "stream-marks")
    schema = T.StructType([*stream.schema.fields, T.StructField("_batch", T.IntegerType())])

    def put(batch: DataFrame, number: int) -> None:
        batch.withColumn("_batch", F.lit(number)).write.mode("overwrite").parquet(f"{out}/batch={number}")

    stream.writeStream.outputMode(mode).option("checkpointLocation", marks).trigger(availableNow=True).foreachBatch(put).start().awaitTermination()
    got = spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(out)
    if keys:
        last = got.groupBy(*keys).agg(F.max_by(F.struct(*[c for c in got.columns if c not in (*keys, "_batch")]), "_batch").alias("_row"))
        return last.select(*keys, "_row.*")
    return got.drop("_batch")
