"""Tokens of the mixing operator against brute force."""

import random
import re

from pyspark.sql import functions as F

from peerjoin.llm.mixing import cell_odds, mix, n_tokens, topic


def test_tokens_are_runs_between_any_spaces(spark):
    draw = random.Random(5)
    texts = ["a   b", "a\tb\rc\x0bd\x0ce", "\n\n  a\n\n\nb\n", "", " \t\n ", None, "x", "\u00e9\u00a0\u00e9 \u4e2d\u6587", "w" + " " * 1_000_000 + "v", "w\t" * 10_000]
    texts += ["".join(draw.choices("ab\u00e9x \t\n\r\x0b\x0c", k=draw.randrange(60))) for _ in range(300)]
    got = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").select("doc_id", n_tokens(F.col("text")).alias("n")).collect()
    assert {r["doc_id"]: r["n"] for r in got} == {i: len(re.findall(r"[^\x20\x09-\x0D]+", t or "")) for i, t in enumerate(texts)}


def test_forms_go_by_characters_not_bytes(spark):
    texts = {0: "слово " * 500, 1: "слово " * 900, 2: "中" * 3_000, 3: "word " * 600, 4: "中文|" * 20 + "中" * 2_000, 5: "中|" * 50 + "中" * 2_000}
    got = spark.createDataFrame(list(texts.items()), "doc_id long, text string").select("doc_id", topic(F.col("text")).alias("form")).collect()
    assert {r["doc_id"]: r["form"] for r in got} == {0: "prose", 1: "long", 2: "prose", 3: "prose", 4: "prose", 5: "table"}


def test_raking_on_the_driver_and_as_a_table_agree_to_the_last_bit(spark, folder):
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    some = docs.select("doc_id", "text", "lang", F.concat("source", F.lit("-"), F.col("doc_id") % 5).alias("source")).unionByName(spark.createDataFrame([(-1, None, None, "empty")], "doc_id long, text string, lang string, source string"))
    how = {"budget": 0.2, "targets": {"lang": {"en": 3.0, "de": 1.0, "nowhere": 9.0}}}
    one, two = ({(r["source"], r["lang"], r["topic"]): (r["tokens"], r["weight"], r["odds"]) for r in cell_odds(some, most_cells=most, **how).collect()} for most in (10_000, 0))
    assert one == two and len(one) > 20


def test_labels_of_any_bytes_are_mixed_alike_on_the_driver_and_as_a_table(spark):
    odd = F.element_at(F.array(*[F.unhex(F.lit(x)) for x in ("61", "6100", "61FE", "61FF", "62")]), (F.col("doc_id") % 5 + 1).cast("int")).cast("string")
    docs = spark.range(60).select(F.col("id").alias("doc_id"), F.repeat(F.lit("w "), (F.col("id") % 7 + 1).cast("int")).alias("text")).withColumns({"source": odd, "lang": F.when(F.col("doc_id") % 2 == 0, "en").otherwise("de")})
    one, two = ({r["doc_id"]: (r["_odds"], r["_kept"]) for r in mix(docs, most_cells=most, budget=0.5).collect()} for most in (10_000, 0))
    assert one == two and len(one) == 60 and all(odds is not None for odds, _ in one.values())
    assert cell_odds(docs).groupBy("source").count().count() == 5
