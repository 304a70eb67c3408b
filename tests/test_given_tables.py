"""Queries that once made their data up read a given table through Spark, and equal their SQL over it."""

import pytest

from peerjoin.workloads import ORACLES, QUERIES

TABLES = {"example_ranks": "customer", "udtf_spec": "part", **dict.fromkeys(("measure_box", "measure_curve", "measure_policies", "measure_ratio", "measure_timeouts", "usage_census"), "orders")}


@pytest.mark.parametrize("name", sorted(TABLES))
def test_the_rows_come_from_a_given_table(name, spark, folder, same_as_sql):
    df = QUERIES[name](spark, folder)
    assert [f.rsplit("/", 1)[-1] for f in df.inputFiles()] == [f"{TABLES[name]}.parquet"]
    assert same_as_sql(df, ORACLES[name]) > 4
