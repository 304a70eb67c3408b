"""Streaming queries run to the end of their files; each must equal the batch result over the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import load, shared_folder
from ..streaming import events as S
from .registry import add

#: One file of far later time ends every window, so that append mode gives all of them.
_END = "2030-01-01 00:00:00"


def _files(spark: SparkSession, folder: str, close: bool = True, repeat: bool = False) -> str:
    """The events as three files in time order, in a folder of their own."""
    e = load(spark, folder, "events").select("event_id", "ts", "user_id", "event_type", "value", "props")
    path = shared_folder(spark, "events")
    cuts = ["2024-01-01", "2024-01-11", "2024-01-21", "2024-03-01"]
    for a, b in zip(cuts[:-1], cuts[1:]):
        part = e.where((F.col("ts") >= F.lit(a).cast("timestamp_ntz")) & (F.col("ts") < F.lit(b).cast("timestamp_ntz"))).coalesce(1)
        (part.unionByName(part).coalesce(1) if repeat else part).write.mode("append").parquet(path)
    if close:
        spark.sql(f"SELECT -1L AS event_id, TIMESTAMP_NTZ '{_END}' AS ts, -1L AS user_id, 'end' AS event_type, 0D AS value, '' AS props").write.mode("append").parquet(path)
    return path


def _naive(df: DataFrame, *cols: str) -> DataFrame:
    return df.withColumns({c: F.col(c).cast("timestamp_ntz") for c in cols})


def _stream(make, mode: str, close: bool = True, repeat: bool = False, keys=None, times=(), drop_end: str | None = None):
    def query(spark: SparkSession, folder: str) -> DataFrame:
        kept = spark.conf.get("spark.sql.shuffle.partitions")
        spark.conf.set("spark.sql.shuffle.partitions", "4")
        try:
            df = S.run_to_end(make(S.event_stream(spark, _files(spark, folder, close, repeat), 100)), mode, keys)
        finally:
            spark.conf.set("spark.sql.shuffle.partitions", kept)
        return _naive(df.where(drop_end) if drop_end else df, *times)

    return query


add("stream_tumbling", _stream(lambda s: S.tumbling(s, "1 day", "1 hour"), "complete", close=False, keys=["start", "event_type"], times=("start",)), "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
add("stream_sliding", _stream(lambda s: S.sliding(s, "2 days", "1 day", "1 hour"), "complete", close=False, keys=["start", "event_type"], times=("start",)), "SELECT start, event_type, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS start, event_type FROM events) t GROUP BY 1, 2")
add(
    "stream_session",
    _stream(lambda s: S.sessions(s, "1 day", "1 hour"), "complete", close=False, keys=["start", "user_id"], times=("start",)),
    """SELECT min(ts) AS start, user_id, count(*) AS n FROM (SELECT user_id, ts, sum(CASE WHEN epoch_us(ts) - epoch_us(prev) >= 86400000000 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s
       FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS prev FROM events) p) m GROUP BY user_id, s""",
)
add("stream_dedup", _stream(lambda s: S.deduplicated(s, "60 days").select("event_id", "user_id"), "append", close=False, repeat=True), "SELECT event_id, user_id FROM events")
add("stream_extreme", _stream(S.extremes, "update", close=False, keys=["event_type"]), "SELECT event_type, max(value) AS top, count(*) AS n FROM events GROUP BY event_type")
add("stream_topn_state", _stream(lambda s: S.top_values(s, 3), "update", close=False, keys=["event_type", "place"]), "SELECT event_type, CAST(place AS INTEGER) AS place, value FROM (SELECT event_type, value, row_number() OVER (PARTITION BY event_type ORDER BY value DESC) AS place FROM events) t WHERE place <= 3")
add("stream_interval_join", _stream(lambda s: S.followed(s, "click", "purchase", "12 HOUR", "60 days"), "append", close=False), "SELECT c.event_id AS first_id, p.event_id AS then_id FROM events c JOIN events p ON c.user_id = p.user_id AND p.ts > c.ts AND p.ts <= c.ts + INTERVAL 12 HOUR WHERE c.event_type = 'click' AND p.event_type = 'purchase'")


def _late(spark: SparkSession, folder: str) -> DataFrame:
    """The oldest file comes last, one file a batch: rows behind the watermark of the batch before last are dropped."""
    e = load(spark, folder, "events").select("event_id", "ts", "user_id", "event_type", "value", "props")
    path = shared_folder(spark, "late")
    for a, b in (("2024-01-21", "2024-01-26"), ("2024-01-26", "2024-03-01"), ("2024-01-01", "2024-01-21")):
        e.where((F.col("ts") >= F.lit(a).cast("timestamp_ntz")) & (F.col("ts") < F.lit(b).cast("timestamp_ntz"))).coalesce(1).write.mode("append").parquet(path)
        import time

        time.sleep(1.1)  # files are taken by their time of change
    stream = S.tumbling(S.event_stream(spark, path, 1), "1 day", "1 hour")
    kept = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "4")
    try:
        df = S.run_to_end(stream, "update", ["start", "event_type"])
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", kept)
    return _naive(df, "start")


add("stream_late_dropped", _late, "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events WHERE ts >= TIMESTAMP '2024-01-21' GROUP BY 1, 2")


def _static(spark: SparkSession, folder: str) -> DataFrame:
    named = load(spark, folder, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    stream = S.enriched(S.event_stream(spark, _files(spark, folder, False), 100), named, "user_id").select("event_id", "c_mktsegment")
    return S.run_to_end(stream, "append")


add("stream_static_join", _static, "SELECT event_id, c_mktsegment FROM events JOIN customer ON c_custkey = user_id")
