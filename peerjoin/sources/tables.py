"""Reading and writing tables, and views that Spark and other SQL engines derive from the same text."""

from __future__ import annotations

import re
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, folder: str, name: str, format: str = "parquet", **options) -> DataFrame:
    return spark.read.format(format).options(**options).load(f"{folder}/{name}.{format}")


def load_jdbc(spark: SparkSession, url: str, table: str, column: str, lower: int, upper: int, parts: int, **options) -> DataFrame:
    """A table read in `parts` ranges of a numeric column, so that no task reads it all."""
    return spark.read.jdbc(url, table, column=column, lowerBound=lower, upperBound=upper, numPartitions=parts, properties=options)


def tables_in(text: str) -> set[str]:
    return set(re.findall(r"\{(\w+)\}", text))


def view(spark: SparkSession, folder: str, text: str) -> DataFrame:
    """text: SQL with tables in braces, as {orders}; the same text without braces runs elsewhere."""
    return spark.sql(text, **{t: load(spark, folder, t) for t in tables_in(text)})


def plain_sql(text: str) -> str:
    return re.sub(r"\{(\w+)\}", r"\1", text)


def shared_folder(spark: SparkSession, label: str) -> str:
    """A fresh path in the folder that all executors share: spark.checkpoint.dir; where it is unset, a local master gets one of its own."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        import tempfile

        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir: executors need a folder that all of them share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="peerjoin-"))
        base = spark.sparkContext.getCheckpointDir()
    path = f"{base.rstrip('/')}/{label}-{uuid.uuid4().hex}"
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(hadoop)
    return path


def round_trip(df: DataFrame, format: str) -> DataFrame:
    """Written in a format and read back with its schema."""
    path = shared_folder(df.sparkSession, f"trip-{format}")
    options = {"header": "true"} if format == "csv" else {}
    df.write.format(format).options(**options).save(path)
    return df.sparkSession.read.format(format).options(**options).schema(df.schema).load(path)


def save_bucketed(df: DataFrame, table: str, by: str, buckets: int, sort: str | None = None) -> DataFrame:
    """A bucketed, sorted catalog table: windows and joins on `by` need no shuffle of it."""
    df.write.mode("overwrite").bucketBy(buckets, by).sortBy(sort or by).option("path", shared_folder(df.sparkSession, table)).saveAsTable(table)
    return df.sparkSession.table(table)


def save_clustered(df: DataFrame, path: str, *by: str, bloom: str | None = None) -> DataFrame:
    """Range-clustered and sorted files, so that row groups are skipped by their least and greatest values."""
    writer = df.repartitionByRange(*by).sortWithinPartitions(*by).write.mode("overwrite")
    if bloom:
        writer = writer.option(f"parquet.bloom.filter.enabled#{bloom}", "true")
    writer.parquet(path)
    return df.sparkSession.read.parquet(path)


#: Shares of distinct group values in the grids, in per cent of the rows.
DISTINCT_SHARES = (0.001, 0.003, 0.01, 0.03, 0.1, 0.3, 1, 3, 10, 30)
#: Upper bounds of the outer condition in the aggregate grid: c < bound keeps 0.01 per cent a unit.
BOUNDS = (1, 2, 4, 8, 16, 32, 64, 128, 256, 512, 1024, 2048)


def grid_sql(groups: int, padded: bool = False) -> str:
    """a unique, b with `groups` values, c uniform in 0..10000, padding of 100 characters."""
    pad = ", lpad('x', 100, 'x') AS padding" if padded else ""
    return f"SELECT o_orderkey AS a, (o_orderkey * 31 + 7) % {groups} AS b, (o_orderkey * 7919 + 13) % 10001 AS c{pad} FROM {{orders}}"


def grid_range(spark: SparkSession, n: int, share: float, padded: bool = False) -> DataFrame:
    groups = max(1, int(n * share / 100))
    df = spark.range(n).select(F.col("id").alias("a"), ((F.col("id") * 31 + 7) % groups).alias("b"), ((F.col("id") * 7919 + 13) % 10001).alias("c"))
    return df.withColumn("padding", F.lpad(F.lit("x"), 100, "x")) if padded else df


ORDERS = "SELECT o_custkey AS b, o_orderdate AS c, o_orderkey AS id, CAST(round(o_totalprice * 100) AS BIGINT) AS v, o_orderstatus AS st FROM {orders}"
ORDERS_NULLS = "SELECT nullif(o_custkey % 170, 0) AS b, CASE WHEN o_orderkey % 11 <> 0 AND o_custkey % 170 <> 5 THEN o_orderdate END AS c, o_orderkey AS id, CAST(round(o_totalprice * 100) AS BIGINT) AS v FROM {orders}"
EVENTS = "SELECT event_type AS b, CAST(floor(value) AS BIGINT) AS c, event_id AS id, user_id AS v FROM {events}"
LINES = "SELECT l_partkey AS b, CAST(round(l_extendedprice * 100) AS BIGINT) AS c, l_orderkey AS id, l_linenumber AS ln, l_suppkey AS v FROM {lineitem}"
OFFERS = """SELECT l_partkey AS partkey, l_suppkey AS suppkey, CAST(round(l_extendedprice / l_quantity * 100) AS BIGINT) AS price
FROM {lineitem} JOIN {part} ON p_partkey = l_partkey JOIN {supplier} ON s_suppkey = l_suppkey JOIN {nation} ON n_nationkey = s_nationkey JOIN {region} ON r_regionkey = n_regionkey
WHERE p_size <= 15 AND r_name = 'EUROPE'"""
REVENUE = """SELECT l_suppkey AS suppkey, sum(CAST(l_extendedprice * (1 - l_discount) AS DECIMAL(18, 4))) AS total
FROM {lineitem} WHERE l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1996-04-01' GROUP BY l_suppkey"""
PART_LINES = "SELECT l_partkey AS b, CAST(l_quantity AS BIGINT) AS quantity, CAST(round(l_extendedprice * 100) AS BIGINT) AS price, p_brand, p_type, p_size FROM {lineitem} JOIN {part} ON p_partkey = l_partkey"
