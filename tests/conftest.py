import os
import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))
os.environ["PYTHONPATH"] = f"{Path(__file__).resolve().parents[1]}:{os.environ.get('PYTHONPATH', '')}"
FOLDER = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    s = SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "4g").getOrCreate()
    s.sparkContext.setLogLevel("ERROR")
    yield s


@pytest.fixture(scope="session")
def folder():
    return FOLDER


@pytest.fixture(scope="session")
def duck():
    import duckdb

    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{FOLDER}/{t}.parquet'")
    return c


def plain(value):
    """A value by which results of two engines compare."""
    import math

    if value is None or (isinstance(value, float) and math.isnan(value)):
        return ""
    if isinstance(value, float):
        return str(round(value, 4))
    return str(value)


@pytest.fixture(scope="session")
def same_as_sql(duck):
    def check(df, sql: str) -> int:
        got = duck.sql(sql)
        cols = sorted(df.columns)
        assert cols == sorted(got.columns)
        at = [got.columns.index(c) for c in cols]
        theirs = sorted(tuple(plain(r[i]) for i in at) for r in got.fetchall())
        mine = sorted(tuple(plain(r[c]) for c in cols) for r in df.collect())
        assert mine == theirs
        return len(mine)

    return check
