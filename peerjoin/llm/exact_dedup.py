"""Exact deduplication of texts that are equal once white space is taken out.

Heavy-hitter split. A narrow table (id, length, digest, row number) is written once. A frequent-items sketch (the
Misra-Gries family; Spark's approx_top_k) over it names at most `most_frequent` digests; every digest with more than about
rows / `tracked` copies is among them. The exact winner and size of each are aggregated with map-side partials and
broadcast (a table of `most_frequent` rows at most), so their rows never travel. All other digests go through an ordinary
shuffle: winners and sizes by an aggregate with map-side partials, joined back to the narrow rows. No window, so that no
group is ever gathered in one task. DataFrame functions alone.

Defined cases: a null text counts as empty, and all texts without a visible character are equal. Of equal texts the
one with most code points stays, then the smallest doc_id (a null doc_id comes last); of repeated rows with the same id
exactly one is kept. An empty table gives no rows. Columns other than doc_id and text are ignored, whatever their names;
very long texts are read whole.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, doc_text, spare_name, table, written


def squeezed(text: Column) -> Column:
    """The text without the characters of [\\x20\\x09-\\x0D]."""
    for code in SPACE:
        text = F.replace(text, F.lit(chr(code)), F.lit(""))
    return text


def digest(text: Column) -> Column:
    return F.sha2(squeezed(F.coalesce(text, F.lit(""))).cast("binary"), 256)


def frequent_digests(narrow: DataFrame, most_frequent: int, tracked: int) -> DataFrame:
    top = narrow.select(F.expr(f"approx_top_k(text_sha256, {most_frequent}, {tracked})").alias("top"))
    return top.select(F.explode("top.item").alias("text_sha256"))


def _judged(docs: DataFrame, most_frequent: int, tracked: int) -> DataFrame:
    """doc_id, len, text_sha256, keep_id, group_size, kept, and repeat: another row with the id and length of the one that stays."""
    narrow = doc_text(docs).select("doc_id", F.length("text").alias("len"), digest(F.col("text")).alias("text_sha256"))
    # The row number is fixed by being written; it tells repeated rows apart.
    narrow = written(narrow.withColumn("row", F.monotonically_increasing_id()), "digests")
    best = F.min(F.struct((-F.col("len")).alias("neg_len"), F.col("doc_id").isNull().alias("no_id"), F.col("doc_id"), F.col("row"))).alias("best")
    wins = lambda rows: rows.groupBy("text_sha256").agg(best, F.count("*").alias("group_size"))
    heavy = written(wins(narrow.join(F.broadcast(frequent_digests(narrow, most_frequent, tracked)), "text_sha256", "left_semi")), "winners")
    # Both broadcasts hold most_frequent rows at most.
    rare = narrow.join(F.broadcast(heavy.select("text_sha256")), "text_sha256", "left_anti")
    joined = narrow.join(F.broadcast(heavy), "text_sha256").unionByName(rare.join(wins(rare), "text_sha256"))
    kept = F.col("row") == F.col("best.row")
    alike = F.col("doc_id").eqNullSafe(F.col("best.doc_id")) & (-F.col("len") == F.col("best.neg_len"))
    return joined.select("doc_id", "len", "text_sha256", F.col("best.doc_id").alias("keep_id"), "group_size", kept.alias("kept"), (alike & ~kept).alias("repeat"))


def exact_groups(docs: DataFrame, most_frequent: int = 1000, tracked: int = 16384) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256."""
    return _judged(docs, most_frequent, tracked).select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


def drop_exact_copies(docs: DataFrame, most_frequent: int = 1000, tracked: int = 16384) -> DataFrame:
    """The rows of docs that stay, with all their columns.

    Who goes is decided on narrow rows; whole rows meet the list of those that go just once, by one shuffle on (id, digest, length),
    at every size by the same plan: the list grows with the input, so it is never broadcast. Of rows that share the id, length and digest of the one that stays, one stays.
    """
    id_, sha, size, g_id, g_sha, g_len = spare_name(docs, "own_id", "own_sha", "own_len", "g_id", "g_sha", "g_len")
    goes = written(_judged(docs, most_frequent, tracked).where("not kept").select(F.col("doc_id").alias(g_id), F.col("text_sha256").alias(g_sha), F.col("len").alias(g_len), "repeat"), "goes")
    keyed = docs.withColumns({id_: F.col("doc_id"), sha: digest(F.col("text")), size: F.length(F.coalesce("text", F.lit("")))})
    same = F.col(id_).eqNullSafe(F.col(g_id)) & (F.col(sha) == F.col(g_sha)) & (F.col(size) == F.col(g_len))
    stays = keyed.join(goes.where("not repeat").drop("repeat").distinct().hint("merge"), same, "left_anti")
    repeats = goes.where("repeat").drop("repeat").distinct()
    if not repeats.isEmpty():
        once = stays.join(repeats, same, "left_semi").dropDuplicates([id_, sha, size])
        stays = stays.join(repeats, same, "left_anti").unionByName(once)
    return stays.select(*docs.columns)


def op8_exact_dedup(spark, sf_dir: str) -> DataFrame:
    return exact_groups(table(spark, sf_dir, "documents"))


OP8_SQL = r"""
WITH d AS (
  SELECT doc_id, length(coalesce(text, '')) AS len,
         sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) AS text_sha256
  FROM documents
)
SELECT doc_id,
       first_value(doc_id) OVER (PARTITION BY text_sha256 ORDER BY len DESC, doc_id ASC NULLS LAST) AS keep_id,
       count(*) OVER (PARTITION BY text_sha256) AS group_size,
       row_number() OVER (PARTITION BY text_sha256 ORDER BY len DESC, doc_id ASC NULLS LAST) = 1 AS kept,
       text_sha256
FROM d
"""
