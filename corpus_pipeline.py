"""A corpus pipeline of five stages over the training-data operators, each over all that the one before kept.

A stage takes (spark, docs, sf_dir) and returns a DataFrame; run() writes it as Parquet into the shared folder and reads
it back as the next stage's docs. All but the last return the columns of documents.

language: each text's language is predicted; texts predicted `und` go, and a null lang takes the prediction. exact: one row of each group of equal texts stays. near: of each
group of near duplicates the row with the smallest doc_id stays. mix: rows are sampled by raked token weights. tokens:
every text left is encoded and decoded.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from peerjoin.llm.common import written
from peerjoin.llm.exact_dedup import drop_exact_copies
from peerjoin.llm.language_id import keep_identified
from peerjoin.llm.mixing import keep_mix
from peerjoin.llm.ngram_join import keep_one_each
from peerjoin.llm.pieces import token_digests


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return keep_identified(docs)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_exact_copies(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return keep_one_each(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return keep_mix(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return token_digests(docs)


STAGES = [("language", language), ("exact", exact), ("near", near), ("mix", mix), ("tokens", tokens)]

#: The learnt language stage, the near-duplicate components and the tokeniser can't be told in SQL; see tests/llm.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
