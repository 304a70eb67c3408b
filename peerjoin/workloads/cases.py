"""The motivating query, the normal form, the TPC-H style queries and everyday uses, under the strategies that fit each."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators.peers import peer_agg
from ..operators.ranks import group_extreme
from ..operators.windows import restricted_window, sort_window
from ..plans.spec import TableFacts, WindowItem, by, nested, normalize
from ..sources.tables import OFFERS, ORDERS, PART_LINES, REVENUE, load, shared_folder, view
from .registry import add, add_nested

# Deviation of a reading from its group's mean, last day only.
_EVENTS = "SELECT event_id, user_id, event_type, ts, value FROM {events}"
for _group in ("user_id", "event_type"):
    _text = f"SELECT event_id, {_group}, round(value - mean, 4) AS deviation FROM (SELECT *, avg(value) OVER (PARTITION BY {_group}) AS mean FROM ({_EVENTS}) alpha) t WHERE ts > TIMESTAMP '2024-01-30 00:00:00'"
    for _name, _run in (("linear", sort_window), ("peer_agg", peer_agg), ("restricted", restricted_window)):

        def _motive(spark, folder: str, group=_group, run=_run) -> DataFrame:
            q = nested(view(spark, folder, _EVENTS), ("event_id", group, "ts", "value"), WindowItem("avg", "value", (group,), alias="mean"), "ts > TIMESTAMP_NTZ '2024-01-30 00:00:00'", TableFacts(non_null=frozenset([group])))
            return run(q).select("event_id", group, F.round(F.col("value") - F.col("mean"), 4).alias("deviation"))

        add(f"motive_{_name}_{_group}", _motive, _text)

# An expression over a join, pushed below the window.
_JOINED = "SELECT * FROM {lineitem} JOIN {orders} ON o_orderkey = l_orderkey JOIN {customer} ON c_custkey = o_custkey JOIN {nation} ON n_nationkey = c_nationkey WHERE c_mktsegment = 'BUILDING' AND n_regionkey = 3"
_LOW = "CAST(round(l_extendedprice * (1 - l_discount) * 100) AS BIGINT)"
_LOWEST = f"SELECT DISTINCT min({_LOW}) OVER (PARTITION BY c_custkey) AS low, c_custkey AS custkey, o_orderdate AS day FROM ({_JOINED}) alpha"
add("normalize_before", lambda spark, folder: view(spark, folder, _LOWEST), _LOWEST)
for _name, _run in (("after", sort_window), ("after_peer_agg", peer_agg)):

    def _normal(spark, folder: str, run=_run) -> DataFrame:
        q = normalize(view(spark, folder, _JOINED), {"price": _LOW, "custkey": "c_custkey", "day": "o_orderdate"}, WindowItem("min", "price", ("custkey",), alias="low"), carry=("custkey", "day"))
        return run(q).distinct()

    add(f"normalize_{_name}", _normal, _LOWEST)

# TPC-H 2: the cheapest offers for each part.
_OFFER = WindowItem("rank", None, ("partkey",), by("price"))
_CHEAP = "SELECT partkey, suppkey, price FROM (SELECT *, rank() OVER (PARTITION BY partkey ORDER BY price) AS w FROM (" + OFFERS + ") alpha) t WHERE w = 1"
_SOLID = TableFacts(non_null=frozenset(["partkey", "price"]), expensive=True)
for _name, _run in (("linear", sort_window), ("extreme", group_extreme)):
    add(f"tpch_q2_{_name}", lambda spark, folder, run=_run: run(nested(view(spark, folder, OFFERS), ("partkey", "suppkey", "price"), _OFFER, "w = 1", _SOLID)), _CHEAP)
add("tpch_q2_classic", lambda spark, folder: view(spark, folder, f"WITH o AS ({OFFERS}) SELECT partkey, suppkey, price FROM o x WHERE price = (SELECT min(price) FROM o y WHERE y.partkey = x.partkey)"), _CHEAP)

# TPC-H 15: the supplier with most revenue in a quarter; the source is an aggregate, and is read twice by the join.
_REV = WindowItem("rank", None, (), by("-total_"))
_BEST = "SELECT suppkey, total FROM (SELECT *, rank() OVER (ORDER BY total DESC NULLS LAST) AS w FROM (" + REVENUE + ") alpha) t WHERE w = 1"


def _revenue(spark, folder: str, run, stored: bool = False) -> DataFrame:
    alpha = view(spark, folder, REVENUE)
    if stored:
        # Written once to the shared folder, so that the second reading is a scan.
        path = shared_folder(spark, "revenue")
        alpha.write.parquet(path)
        alpha = spark.read.parquet(path)
    return run(nested(alpha, ("suppkey", "total"), _REV, "w = 1", TableFacts((frozenset(["suppkey"]),), expensive=not stored)))


add("tpch_q15_linear", lambda spark, folder: _revenue(spark, folder, sort_window), _BEST)
add("tpch_q15_extreme", lambda spark, folder: _revenue(spark, folder, group_extreme), _BEST)
add("tpch_q15_extreme_stored", lambda spark, folder: _revenue(spark, folder, group_extreme, True), _BEST)

# TPC-H 17: lines far below their part's mean (or a share of its sum) for a few parts.
for _func, _cond in (("avg", "5 * quantity < w"), ("sum", "100 * quantity < w")):
    _item = WindowItem(_func, "quantity", ("b",))
    _text = f"SELECT round(sum(price) / 700.0, 2) AS avg_yearly FROM (SELECT *, {_func}(quantity) OVER (PARTITION BY b) AS w FROM ({PART_LINES}) alpha) t WHERE p_brand = 'Brand#12' AND p_type = 'STANDARD' AND p_size <= 5 AND {_cond}"
    for _name, _run in (("linear", sort_window), ("peer_agg", peer_agg), ("restricted", restricted_window)):

        def _small(spark, folder: str, item=_item, cond=_cond, run=_run) -> DataFrame:
            q = nested(view(spark, folder, PART_LINES), ("b", "quantity", "price", "p_brand", "p_type", "p_size"), item, f"p_brand = 'Brand#12' AND p_type = 'STANDARD' AND p_size <= 5 AND {cond}", TableFacts(non_null=frozenset(["b"])))
            return run(q).agg(F.round(F.sum("price") / F.lit(700.0), 2).alias("avg_yearly"))

        add(f"tpch_q17_{_name}" if _func == "avg" else f"tpch_q17_sum_{_name}", _small, _text)

# Everyday: the last turn of each conversation, the longest documents of each source, the newest orders by status.
add_nested("latest_turn", "SELECT conv_id, turn, role, text FROM {conversations}", ("conv_id", "turn", "role", "text"), WindowItem("row_number", None, ("conv_id",), by("-turn")), "w = 1", ("sort_window", "group_extreme", "group_argmin", "group_nth"), TableFacts((frozenset(["conv_id", "turn"]),), frozenset(["conv_id", "turn"])))
add_nested("longest_doc_per_source", "SELECT doc_id, source, n_chars FROM {documents}", ("doc_id", "source", "n_chars"), WindowItem("rank", None, ("source",), by("-n_chars")), "w <= 3", ("sort_window", "group_nth", "key_topn"), TableFacts((frozenset(["doc_id"]),), frozenset(["source", "n_chars"])))
add_nested("newest_by_status", ORDERS, ("st", "c", "id"), WindowItem("dense_rank", None, ("st",), by("-c_")), "w <= 2", ("sort_window", "group_nth", "key_topn"), TableFacts(non_null=frozenset(["st", "c"])))
add_nested("quality_by_label", "SELECT l.doc_id, toxic, quality FROM {labels} l", ("doc_id", "toxic", "quality"), WindowItem("rank", None, ("toxic",), by("-quality")), "w = 1", ("sort_window", "group_extreme"), TableFacts(non_null=frozenset(["toxic", "quality"])))


def islands(df: DataFrame, key: str, ts: str, gap_seconds: int) -> DataFrame:
    """Runs of rows of a key whose neighbours are at most gap_seconds apart: key, island, first, last, n."""
    w = Window.partitionBy(key).orderBy(ts)
    step = F.unix_micros(F.col(ts).cast("timestamp")) - F.unix_micros(F.lag(ts).over(w).cast("timestamp"))
    marked = df.withColumn("island", F.sum(F.when(step > gap_seconds * 1_000_000, 1).otherwise(0)).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return marked.groupBy(key, "island").agg(F.min(ts).alias("first"), F.max(ts).alias("last"), F.count("*").alias("n"))


add(
    "win_islands",
    lambda spark, folder: islands(load(spark, folder, "events"), "user_id", "ts", 86400),
    """SELECT user_id, island, min(ts) AS first, max(ts) AS last, count(*) AS n FROM (
       SELECT user_id, ts, CAST(sum(CASE WHEN epoch_us(ts) - epoch_us(prev) > 86400000000 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS BIGINT) AS island
       FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS prev FROM events) p) m GROUP BY user_id, island""",
)
