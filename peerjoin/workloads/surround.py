"""The operators around the method: scans, sinks, joins, aggregates, sorts, set operations, functions and subqueries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.joins import asof_join, range_join
from ..operators.nth import bounded_nth, nth_low_udaf
from ..sources.tables import load, round_trip, save_bucketed, view
from .registry import add


def both(name: str, text: str) -> None:
    """A query whose text Spark and the oracle share."""
    add(name, lambda spark, folder: view(spark, folder, text), text)


def on(table: str, run):
    return lambda spark, folder: run(load(spark, folder, table))


both("scan_prune_filter", "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey FROM {lineitem} WHERE l_shipdate >= TIMESTAMP '1997-06-01' AND l_shipdate < TIMESTAMP '1997-07-01'")
_ORDERS = "SELECT o_orderkey, o_custkey, o_orderstatus, o_orderdate FROM orders"
for _format in ("parquet", "csv", "json", "orc"):
    add(f"sink_roundtrip_{_format}", lambda spark, folder, f=_format: round_trip(load(spark, folder, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderdate"), f), _ORDERS)


def _bucketed(spark: SparkSession, folder: str) -> DataFrame:
    t = save_bucketed(load(spark, folder, "orders").select("o_orderkey", "o_custkey"), "orders_bucketed", "o_custkey", 8)
    return t.groupBy("o_custkey").agg(F.max("o_orderkey").alias("newest"))


add("sink_bucketed", _bucketed, "SELECT o_custkey, max(o_orderkey) AS newest FROM orders GROUP BY o_custkey")
both("proj_case_cast", "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'some' ELSE 'much' END AS band, CAST(floor(c_acctbal) AS BIGINT) AS whole FROM {customer}")
both("filter_in_between_like", "SELECT p_partkey, p_name FROM {part} WHERE p_brand IN ('Brand#12', 'Brand#23') AND p_size BETWEEN 5 AND 25 AND p_name LIKE '%a%'")
both("filter_nullsafe", "SELECT o_orderkey FROM (SELECT o_orderkey, nullif(o_custkey % 7, 0) AS m FROM {orders}) t WHERE m IS NOT DISTINCT FROM NULL OR m IS NOT DISTINCT FROM 3")
_PARTS = "SELECT l_orderkey, l_linenumber, l_suppkey, p_brand FROM lineitem JOIN part ON p_partkey = l_partkey WHERE p_size < 10"
for _name, _hint in (("broadcast", "broadcast"), ("shuffle_hash", "shuffle_hash"), ("sort_merge", "merge")):
    add(
        f"join_inner_{_name}",
        lambda spark, folder, hint=_hint: load(spark, folder, "lineitem").join(load(spark, folder, "part").where("p_size < 10").hint(hint), F.col("p_partkey") == F.col("l_partkey")).select("l_orderkey", "l_linenumber", "l_suppkey", "p_brand"),
        _PARTS,
    )
for _kind in ("LEFT", "RIGHT", "FULL"):
    both(f"join_{_kind.lower()}", f"SELECT c_custkey, o_orderkey FROM (SELECT * FROM {{customer}} WHERE c_nationkey < 9) c {_kind} JOIN (SELECT * FROM {{orders}} WHERE o_orderstatus = 'F') o ON c_custkey = o_custkey")
both("join_cross", "SELECT r_name, n_name FROM {region} CROSS JOIN {nation}")
both("join_semi", "SELECT c_custkey FROM {customer} WHERE EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
both("join_anti", "SELECT c_custkey FROM {customer} WHERE NOT EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
both("join_theta_nested_loop", "SELECT x.p_partkey AS cheap, y.p_partkey AS dear FROM (SELECT * FROM {part} WHERE p_size = 1) x JOIN (SELECT * FROM {part} WHERE p_size = 2) y ON x.p_retailprice < y.p_retailprice AND y.p_retailprice < x.p_retailprice + 20")


def _near_orders(spark: SparkSession, folder: str) -> DataFrame:
    o = load(spark, folder, "orders").select("o_custkey", "o_orderkey", F.unix_micros(F.col("o_orderdate").cast("timestamp")).alias("at"))
    other = o.select("o_custkey", F.col("o_orderkey").alias("other"), F.col("at").alias("other_at"))
    pairs = range_join(o, other, ["o_custkey"], F.col("at"), F.col("other_at"), 3 * 86400e6)
    return pairs.where("o_orderkey < other").select("o_custkey", "o_orderkey", "other")


add("join_range_binned", _near_orders, "SELECT a.o_custkey, a.o_orderkey, b.o_orderkey AS other FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderkey < b.o_orderkey AND abs(epoch_us(a.o_orderdate) - epoch_us(b.o_orderdate)) <= 259200000000")


def _asof(spark: SparkSession, folder: str) -> DataFrame:
    e = load(spark, folder, "events").select("event_id", "user_id", "ts", "event_type")
    bought = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    seen = e.where("event_type = 'view'").select("user_id", "ts", "event_id")
    return asof_join(bought, seen, "user_id", "ts", "event_id", "last_view")


add("join_asof", _asof, "SELECT p.event_id, p.user_id, p.ts, (SELECT max_by(v.event_id, v.ts) FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts <= p.ts) AS last_view FROM events p WHERE p.event_type = 'purchase'")
both("join_interval", "SELECT c.event_id AS click, p.event_id AS purchase FROM {events} c JOIN {events} p ON c.user_id = p.user_id AND p.ts > c.ts AND p.ts <= c.ts + INTERVAL 12 HOUR WHERE c.event_type = 'click' AND p.event_type = 'purchase'")
both("join_lateral_agg", "SELECT c_custkey, t.n, t.newest FROM {customer} LEFT JOIN LATERAL (SELECT count(*) AS n, max(o_orderkey) AS newest FROM {orders} WHERE o_custkey = c_custkey) t ON true")
both("join_nullsafe", "SELECT a.g, a.n, b.n AS n2 FROM (SELECT nullif(o_custkey % 17, 0) AS g, count(*) AS n FROM {orders} GROUP BY 1) a JOIN (SELECT nullif(c_custkey % 17, 0) AS g, count(*) AS n FROM {customer} GROUP BY 1) b ON a.g IS NOT DISTINCT FROM b.g")
both("agg_hash", "SELECT l_returnflag, l_linestatus, CAST(sum(l_quantity) AS BIGINT) AS quantity, round(avg(l_discount), 6) AS discount, count(*) AS n FROM {lineitem} GROUP BY l_returnflag, l_linestatus")
both("agg_sort_string_min", "SELECT o_custkey, min(o_orderpriority) AS first_priority FROM {orders} GROUP BY o_custkey")
both("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_suppkey) AS suppliers, count(DISTINCT l_partkey) AS parts FROM {lineitem} GROUP BY l_returnflag")
both("agg_filter_clause", "SELECT l_suppkey, count(*) FILTER (WHERE l_quantity > 25) AS big, count(*) AS n FROM {lineitem} GROUP BY l_suppkey")


def _cheapest_dearest(orders: DataFrame) -> DataFrame:
    """Of orders of equal price the one of least key, which comes first in the table; an order without a price is neither."""
    priced = lambda key: F.when(F.col("o_totalprice").isNotNull(), F.struct("o_totalprice", key))
    return orders.groupBy("o_custkey").agg(F.min_by("o_orderkey", priced(F.col("o_orderkey"))).alias("cheapest"), F.max_by("o_orderkey", priced(-F.col("o_orderkey"))).alias("dearest"))


add("agg_minby_maxby", on("orders", _cheapest_dearest), "SELECT o_custkey, min_by(o_orderkey, o_totalprice) AS cheapest, max_by(o_orderkey, o_totalprice) AS dearest FROM orders GROUP BY o_custkey")
both("agg_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM {lineitem} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
both("agg_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM {lineitem} GROUP BY CUBE (l_returnflag, l_linestatus)")
both("agg_rollup", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM {lineitem} GROUP BY ROLLUP (l_returnflag, l_linestatus)")
add("agg_pivot", on("lineitem", lambda d: d.groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).count()), "SELECT l_returnflag, nullif(count(*) FILTER (WHERE l_linestatus = 'F'), 0) AS \"F\", nullif(count(*) FILTER (WHERE l_linestatus = 'O'), 0) AS \"O\" FROM lineitem GROUP BY l_returnflag")
add("agg_approx_distinct", on("orders", lambda d: d.agg(F.approx_count_distinct("o_custkey", 0.02).alias("customers"))))
both("agg_percentile", "SELECT o_orderstatus, median(o_orderkey) AS mid FROM {orders} GROUP BY o_orderstatus")
both("sort_multi_nulls", "SELECT g, o_orderkey, row_number() OVER (ORDER BY g DESC NULLS FIRST, o_orderkey) AS place FROM (SELECT nullif(o_custkey % 5, 0) AS g, o_orderkey FROM {orders}) t ORDER BY g DESC NULLS FIRST, o_orderkey")
both("topk_global", "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 50")


def with_ties(df: DataFrame, column: str, k: int) -> DataFrame:
    """The k greatest rows and all that tie with the last of them: a bounded top-k for the threshold, then a filter."""
    least = df.orderBy(F.desc(column)).select(F.col(column).alias("_v")).limit(k).agg(F.min("_v").alias("_least"))
    return df.join(F.broadcast(least), F.col(column) >= F.col("_least")).drop("_least")


add("topk_with_ties", on("lineitem", lambda d: with_ties(d.select("l_orderkey", "l_linenumber", "l_partkey", "l_quantity"), "l_quantity", 10)), "SELECT l_orderkey, l_linenumber, l_partkey, l_quantity FROM (SELECT *, rank() OVER (ORDER BY l_quantity DESC) AS w FROM lineitem) t WHERE w <= 10")
both("limit_offset", "SELECT o_orderkey FROM {orders} ORDER BY o_orderkey LIMIT 20 OFFSET 40")
_KEYS = "(SELECT c_custkey AS k FROM {customer} WHERE c_nationkey < 12)", "(SELECT o_custkey AS k FROM {orders} WHERE o_orderstatus = 'F')"
for _name, _op in (("union_all", "UNION ALL"), ("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT"), ("except_all", "EXCEPT ALL"), ("intersect_all", "INTERSECT ALL")):
    both(f"set_{_name}", f"SELECT k FROM {_KEYS[0]} a {_op} SELECT k FROM {_KEYS[1]} b")
both("str_normalize", "SELECT doc_id, lower(trim(text)) AS normal, length(text) AS n, concat(lang, '-', source) AS tag, lpad(CAST(doc_id AS VARCHAR(20)), 8, '0') AS id8 FROM {documents}")
both("str_substr", "SELECT p_partkey, lower(trim(substr(p_name, 1, 8))) AS head FROM {part}")
add("str_regexp", on("documents", lambda d: d.select("doc_id", F.regexp_extract("text", r"([0-9]+)", 1).alias("number"), F.regexp_replace("source", "[0-9]", "#").alias("kind"), F.col("text").rlike("[|]").alias("piped"))), "SELECT doc_id, regexp_extract(text, '([0-9]+)', 1) AS number, regexp_replace(source, '[0-9]', '#', 'g') AS kind, regexp_matches(text, '[|]') AS piped FROM documents")
add("str_split_count", on("documents", lambda d: d.select("doc_id", F.size(F.split("text", " ")).alias("pieces"))), "SELECT doc_id, len(string_split(text, ' ')) AS pieces FROM documents")
both("date_trunc_month", "SELECT date_trunc('month', o_orderdate) AS month, count(*) AS n FROM {orders} GROUP BY 1")
add("date_diff_interval", on("orders", lambda d: d.select("o_orderkey", F.datediff(F.lit("1998-12-31"), "o_orderdate").alias("days"), (F.col("o_orderdate") + F.expr("INTERVAL 90 DAY")).alias("due"))), "SELECT o_orderkey, datediff('day', CAST(o_orderdate AS DATE), DATE '1998-12-31') AS days, o_orderdate + INTERVAL 90 DAY AS due FROM orders")
both("date_extract", "SELECT o_orderkey, extract(year FROM o_orderdate) AS y, extract(month FROM o_orderdate) AS m, last_day(o_orderdate) AS month_end FROM {orders}")
both("math_round_mod", "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(round(l_extendedprice) AS BIGINT) AS r, l_partkey % 7 AS m, abs(l_suppkey - 50) AS d, greatest(l_partkey, l_suppkey) AS g FROM {lineitem}")
both("math_decimal", "SELECT l_returnflag, sum(CAST(l_extendedprice AS DECIMAL(18, 2))) AS total FROM {lineitem} GROUP BY l_returnflag")
add("arr_sort_slice", on("embeddings", lambda d: d.select("vec_id", F.slice(F.sort_array(F.transform("embedding", lambda x: F.round(x.cast("double"), 4)), asc=False), 1, 3).alias("top")).select("vec_id", *[F.get("top", F.lit(i)).alias(f"t{i}") for i in range(3)])), "SELECT vec_id, t[1] AS t0, t[2] AS t1, t[3] AS t2 FROM (SELECT vec_id, list_reverse_sort(list_transform(embedding, lambda x: round(CAST(x AS DOUBLE), 4))) AS t FROM embeddings) s")
add("arr_explode", on("embeddings", lambda d: d.select("label", F.explode("embedding").alias("x")).groupBy("label").agg(F.count("*").alias("n"), F.count_if(F.col("x") > 0).alias("positive"))), "SELECT label, count(*) AS n, count(*) FILTER (WHERE x > 0) AS positive FROM (SELECT label, unnest(embedding) AS x FROM embeddings) t GROUP BY label")
add("arr_transform_norm", on("embeddings", lambda d: d.select("vec_id", F.round(F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))), 3).alias("norm"))), "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE)))), 3) AS norm FROM embeddings")
add("json_props", on("events", lambda d: d.groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n"))), "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
both("sub_scalar", "SELECT o_orderkey FROM {orders} WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.7 FROM {orders})")
both("sub_exists", "SELECT s_suppkey FROM {supplier} WHERE EXISTS (SELECT 1 FROM {lineitem} WHERE l_suppkey = s_suppkey AND l_quantity > 49)")
both("sub_in", "SELECT o_orderkey FROM {orders} WHERE o_custkey IN (SELECT c_custkey FROM {customer} WHERE c_mktsegment = 'BUILDING')")
both("cte_reuse", "WITH t AS (SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY o_custkey) SELECT a.o_custkey, a.n FROM t a JOIN (SELECT max(n) AS most FROM t) b ON a.n = b.most")
both("win_moving_avg", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS mean FROM {events}")
both("win_running_total", "SELECT o_orderkey, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS BIGINT) AS total FROM {orders}")
both("win_ratio_to_group", "SELECT o_orderkey, round(o_totalprice / sum(o_totalprice) OVER (PARTITION BY o_custkey), 6) AS share FROM {orders}")


def _scaled(spark: SparkSession, folder: str) -> DataFrame:
    import pandas as pd
    from pyspark.sql.functions import pandas_udf

    def scale(quantity: pd.Series, discount: pd.Series) -> pd.Series:
        return (quantity * (1 - discount)).round(4)

    scale.__annotations__ = {"quantity": pd.Series, "discount": pd.Series, "return": pd.Series}
    lines = load(spark, folder, "lineitem")
    return lines.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", pandas_udf(scale, "double")("l_quantity", "l_discount").alias("net"))


add("udf_scalar_pandas", _scaled, "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, round(l_quantity * (1 - l_discount), 4) AS net FROM lineitem")
add("udaf_nth", lambda spark, folder: load(spark, folder, "lineitem").groupBy("l_suppkey").agg(nth_low_udaf(3)("l_quantity").alias("third")), "SELECT l_suppkey, max(l_quantity) FILTER (WHERE k = 3) AS third FROM (SELECT l_suppkey, l_quantity, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_quantity) AS k FROM lineitem) t GROUP BY l_suppkey")


#: A SQL text for each part: two windows named after the part, or none.
_PART_TEXTS = """SELECT p_partkey AS id, CASE WHEN p_size <= 40 THEN concat('SELECT rank() OVER (PARTITION BY ', p_type, ' ORDER BY b), sum(x) OVER (PARTITION BY ', replace(p_name, ' ', '_'), ') FROM t')
    ELSE concat('SELECT ', replace(p_name, ' ', '_'), ' FROM t') END AS text FROM {part}"""


def _specs(spark: SparkSession, folder: str) -> DataFrame:
    """A table function that lists the window functions of SQL texts, laterally over a table of texts."""
    import re

    from pyspark.sql.functions import udtf

    @udtf(returnType="func string, groups string")
    class WindowSpecs:
        def eval(self, text: str):
            for m in re.finditer(r"(\w+)\([^()]*\) over \(partition by (\w+)", text.lower()):
                yield m[1], m[2]

    spark.udtf.register("window_specs", WindowSpecs)
    return spark.sql("SELECT id, func, groups FROM {texts} AS s, LATERAL window_specs(text)", texts=view(spark, folder, _PART_TEXTS))


_SPEC = r"(\w+)\([^()]*\) over \(partition by (\w+)"
add("udtf_spec", _specs, f"SELECT id, unnest(regexp_extract_all(lower(text), '{_SPEC}', 1)) AS func, unnest(regexp_extract_all(lower(text), '{_SPEC}', 2)) AS groups FROM ({_PART_TEXTS}) s")
add("arrow_topn", lambda spark, folder: bounded_nth(load(spark, folder, "lineitem"), ["l_suppkey"], F.col("l_orderkey"), 3, largest=True, impl="arrow").select("l_suppkey", *[F.get("vals", F.lit(i)).alias(f"v{i}") for i in range(3)]), "SELECT l_suppkey, max(l_orderkey) FILTER (WHERE k = 1) AS v0, max(l_orderkey) FILTER (WHERE k = 2) AS v1, max(l_orderkey) FILTER (WHERE k = 3) AS v2 FROM (SELECT l_suppkey, l_orderkey, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_orderkey DESC) AS k FROM lineitem) t GROUP BY l_suppkey")
