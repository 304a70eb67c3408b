"""Window values by a second reference to the source: aggregates over the rows that a row's frame holds."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.nullsafe import before, null_safe_join, order_columns, renamed, same_group, sort_token
from ..plans.legality import refusal, require
from ..plans.spec import RANKS, NestedWindowQuery, Unsupported, WindowItem
from ..sources.tables import shared_folder
from .windows import aggregate, finish, test_condition, touched


def _in_range(item: WindowItem, kind: T.DataType, own: Column, peer: Column) -> Column:
    """Whether the peer's order value lies in the frame; a NULL's frame takes the NULLs, and unbounded ends what is beyond."""
    key, f = item.order_by[0], item.frame

    def moved(bound) -> Column:
        if bound == 0:
            return own
        if isinstance(bound, str):
            back = bound.startswith("-")
            text = bound.lstrip("-")
            shift = F.expr(text)
            return own - shift if back != (not key.asc) else own + shift
        return own + F.lit(bound) if key.asc else own - F.lit(bound)

    conds = []
    if f.lo is not None:
        conds.append(peer >= moved(f.lo) if key.asc else peer <= moved(f.lo))
    if f.hi is not None:
        conds.append(peer <= moved(f.hi) if key.asc else peer >= moved(f.hi))
    inside = own.isNotNull() & peer.isNotNull() & reduce(lambda a, b: a & b, conds, F.lit(True))
    nulls = own.isNull() & peer.isNull()
    # NULLs lie at one end: an unbounded frame that reaches that end holds them, and a NULL's frame what is past them.
    if (f.lo is None and key.nulls_lead) or (f.hi is None and not key.nulls_lead):
        nulls = nulls | (own.isNotNull() & peer.isNull())
    if (f.hi is None and key.nulls_lead) or (f.lo is None and not key.nulls_lead):
        nulls = nulls | (own.isNull() & peer.isNotNull())
    return inside | nulls


def _value(item: WindowItem, df: DataFrame, arg: Column | None) -> Column:
    if item.func in ("rank", "row_number"):
        return F.count("_peer") + 1
    if item.func == "dense_rank":
        # A NULL order value counts as a value: the wrapper around it is not NULL, unless the left join found nothing.
        return F.count_distinct(F.when(F.col("_peer").isNotNull(), F.struct("_tok"))) + 1
    if item.func == "count_star":
        return F.count("_peer")
    return aggregate(item, arg)


def peer_values(q: NestedWindowQuery, item: WindowItem, df: DataFrame, impl: str = "probe_key") -> DataFrame:
    """df (rows already filtered) with the item's value, from rows of q.source.

    "probe_key": the value depends on a row through its group and order value alone, so it is worked out once for each
    distinct pair that df has. "row_join": once for each row; df needs a declared key. "lateral": Spark's own
    correlated subquery, to compare plans.
    """
    groups, keys = list(item.partition_by), [k.col for k in item.order_by]
    if impl == "lateral":
        return _lateral(q, item, df)
    ordered = bool(keys)
    probe_cols = list(dict.fromkeys([*groups, *keys])) if ordered else groups
    source = touched(q, q.source, item)
    if not ordered and impl == "probe_key":
        sums = source.withColumn("_peer", F.lit(1)).groupBy(*groups).agg(_value(item, source, F.col(item.arg) if item.arg else None).alias(item.alias))
        sums = sums.select(*renamed(sums, groups, "_g_"), item.alias)
        return null_safe_join(df, sums, groups, "_g_", q.facts) if groups else df.join(F.broadcast(sums))
    row_key = list(next((k for k in q.facts.keys if k <= set(q.carry)), ())) if impl == "row_join" else []
    if impl == "row_join" and not row_key:
        raise Unsupported("row_join needs a key among the carried columns")
    probes = df.select(*dict.fromkeys([*probe_cols, *row_key])) if impl == "row_join" else df.select(*probe_cols).distinct()
    own_cols = probes.columns
    probes = probes.select(*renamed(probes, own_cols, "_p_"))
    peers = source.select(*dict.fromkeys([*groups, *keys, *([item.arg] if item.arg else [])])).withColumn("_peer", F.lit(1))
    on = same_group(groups, "_p_", q.facts)
    if ordered:
        token, largest = sort_token(q.source, item.order_by)
        peers = peers.withColumn("_tok", token)
        own, _ = sort_token(q.source.select(*keys), item.order_by)
        # The same token over the probe's columns.
        probes = probes.withColumnsRenamed({f"_p_{k}": k for k in keys}).withColumn("_own", own).withColumnsRenamed({k: f"_p_{k}" for k in keys})
        if item.frame:
            on = on & _in_range(item, q.source.schema[keys[0]].dataType, F.col(f"_p_{keys[0]}"), F.col(keys[0]))
        else:
            on = on & before(F.col("_tok"), F.col("_own"), largest, strict=item.func in RANKS)
    if item.func == "count_distinct" and ordered and not item.frame:
        # A value counts from its first place on: one peer a value, and a plain count.
        first = (F.max if largest else F.min)("_tok").alias("_tok")
        peers = peers.where(F.col(item.arg).isNotNull()).withColumn("_val", F.col(item.arg)).groupBy(*groups, "_val").agg(first).withColumn("_peer", F.lit(1))
        met = probes.join(peers, on, "left").groupBy(*[f"_p_{c}" for c in own_cols]).agg(F.count("_peer").alias(item.alias))
        return null_safe_join(df, met, own_cols, "_p_", q.facts)
    met = probes.join(peers, on, "left")
    if item.func == "dense_rank" and ordered:
        # Distinct values first, which combines before the shuffle.
        met = met.select(*[f"_p_{c}" for c in own_cols], "_peer", "_tok").distinct()
    sums = met.groupBy(*[f"_p_{c}" for c in own_cols]).agg(_value(item, peers, F.col(item.arg) if item.arg else None).alias(item.alias))
    return null_safe_join(df, sums, own_cols, "_p_", q.facts)


def _lateral(q: NestedWindowQuery, item: WindowItem, df: DataFrame) -> DataFrame:
    if item.func in RANKS or item.frame or len(item.order_by) > 1:
        raise Unsupported("the lateral form is kept for plain aggregates")
    on = [f"peer.{g} <=> own.{g}" for g in item.partition_by]
    for k in item.order_by:
        if not k.asc or not k.nulls_lead:
            raise Unsupported("the lateral form takes ascending order, NULLs first")
        on.append(f"(peer.{k.col} IS NULL OR peer.{k.col} <= own.{k.col})")
    what = {"count_star": "count(*)", "count_distinct": f"count(DISTINCT peer.{item.arg})"}.get(item.func, f"{item.func}(peer.{item.arg})")
    sql = f"SELECT own.*, t.{item.alias} FROM {{left}} own LEFT JOIN LATERAL (SELECT {what} AS {item.alias} FROM {{right}} peer WHERE {' AND '.join(on) or 'true'}) t"
    return df.sparkSession.sql(sql, left=df, right=q.source)


#: Rows of a group that are few enough to be compared with one another, and rounds of blocks at most until they are.
FEW_PEERS, BLOCK_ROUNDS = 2000, 8
_LEAST = -(1 << 63)


def contenders(q: NestedWindowQuery) -> DataFrame:
    """q.source without rows that fail the rank test by whole blocks of peers before them; all peers before a row that stays, stay too.

    Each group's order values are cut into as many even blocks as the root of its rows, and peers are counted by block. Rows behind the
    block in which the count reaches the test's rank can't pass. Blocks that still hold many rows are cut again by their own range.
    The first order column must be a whole number, a date or a timestamp; other sources are given back as they are.
    """
    item, groups = q.item, list(q.item.partition_by)
    if not q.test or item.func not in RANKS or not item.order_by or item.frame:
        return q.source
    key = item.order_by[0]
    kind = q.source.schema[key.col].dataType
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        number = F.expr(f"unix_micros(cast(`{key.col}` as timestamp))")
    elif isinstance(kind, (T.IntegralType, T.DateType)):
        number = (F.unix_date(key.col) if isinstance(kind, T.DateType) else F.col(key.col)).cast("long")
    else:
        return q.source
    # The complement turns the order round without overflow.
    number = number if key.asc else F.bitwise_not(number)
    most = q.test.n if q.test.op == "=" else q.test.n - 1
    source = touched(q, q.source, item)
    narrow = source.select(*groups, number.alias("_number"))
    if item.func == "dense_rank":
        narrow = narrow.distinct()
    limits, left, spark = None, None, source.sparkSession
    upto = F.col("_last").isNull() | (F.col("_number") <= F.col("_last"))
    upto = upto | F.col("_number").isNull() if key.nulls_lead else F.when(F.col("_number").isNull(), F.col("_last").isNull()).otherwise(upto)

    def within(df: DataFrame) -> DataFrame:
        ends = limits.select(*renamed(limits, groups, "_g_"), "_last")
        return null_safe_join(df, ends, groups, "_g_", q.facts).where(upto).drop("_last")

    for _ in range(BLOCK_ROUNDS):
        alive = within(narrow) if limits is not None else narrow
        ends = alive.groupBy(*groups).agg(F.min("_number").cast("double").alias("_from"), F.max("_number").cast("double").alias("_to"), F.count("*").alias("_rows"))
        ends = ends.select(*renamed(ends, groups, "_g_"), "_from", F.greatest((F.col("_to") - F.col("_from")) / F.sqrt("_rows"), F.lit(1.0)).alias("_width"))
        block = F.floor((F.col("_number").cast("double") - F.col("_from")) / F.col("_width"))
        at = F.when(F.col("_number").isNull(), F.lit(-1 if key.nulls_lead else 1 << 62)).otherwise(block)
        blocks = null_safe_join(alive, ends, groups, "_g_", q.facts).withColumn("_block", at).groupBy(*groups, "_block").agg(F.count("*").alias("_n"), F.max("_number").alias("_last"))
        w = Window.partitionBy(*groups).orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)
        held = blocks.withColumn("_before", F.coalesce(F.sum("_n").over(w), F.lit(0))).where(F.col("_before") < most)
        last = F.when(F.col("_block") == -1, F.lit(_LEAST)).otherwise(F.col("_last"))
        found = held.groupBy(*groups).agg(F.max_by(last, "_block").alias("_last"), F.sum("_n").alias("_left"))
        path = shared_folder(spark, "limits")
        (found if groups else found.where("_left is not null")).write.parquet(path)
        limits = spark.read.schema(found.schema).parquet(path)
        was, left = left, limits.agg(F.max("_left")).first()[0] or 0
        if left <= max(FEW_PEERS, 2 * most) or left == was:
            break
    return within(source.withColumn("_number", number)).drop("_number")


def peer_agg(q: NestedWindowQuery, impl: str = "probe_key") -> DataFrame:
    """Every item by peer_values, one after the other; items of one group, order and frame differ in the aggregate alone.
    Under a rank test peers are counted by blocks first, and pair by pair among contenders."""
    require("peer_agg", q)
    if impl == "probe_key" and not q.item.partition_by and q.item.order_by and refusal("blocked_prefix_agg", q) is None:
        # Without groups every probe would meet every row: whole blocks are summed first.
        return blocked_prefix_agg(q)
    source = contenders(q) if impl == "probe_key" else q.source
    df = source.where(q.carried) if q.carried else source
    for item in q.items:
        df = peer_values(q.but(source=source) if item is q.item else q, item, df, impl)
    if q.test:
        df = df.where(test_condition(q.item.alias, q.test))
    return finish(df, q)


def rows_frame_join(q: NestedWindowQuery, ties: tuple[str, ...] = ()) -> DataFrame:
    """ROWS frames: a place in the group's order for each row of touched groups, and a self-join on the interval of places.

    The order must be total: ties names columns that break ties.
    """
    require("rows_frame_join", q)
    item = q.item
    groups = list(item.partition_by)
    w = Window.partitionBy(*groups).orderBy(*order_columns(item.order_by), *[F.col(c) for c in ties])
    placed = touched(q, q.source, item).withColumn("_at", F.row_number().over(w))
    left = placed.where(q.carried) if q.carried else placed
    peers = placed.select(*renamed(placed, groups, "_g_"), F.col("_at").alias("_peer_at"), (F.col(item.arg) if item.arg else F.lit(1)).alias("_val"))
    lo, hi = item.frame.lo, item.frame.hi
    on = same_group(groups, "_g_", q.facts)
    if lo is not None:
        on = on & (F.col("_peer_at") >= F.col("_at") + int(lo))
    if hi is not None:
        on = on & (F.col("_peer_at") <= F.col("_at") + int(hi))
    probes = left.select(*groups, "_at")
    met = probes.join(peers, on, "left").withColumn("_peer", F.when(F.col("_peer_at").isNotNull(), 1))
    value = F.count("_peer") if item.func == "count_star" else aggregate(item, F.col("_val"))
    sums = met.groupBy(*groups, "_at").agg(value.alias(item.alias)).withColumnRenamed("_at", "_a__at")
    sums = sums.select(*renamed(sums, groups, "_a_"), "_a__at", item.alias)
    out = null_safe_join(left, sums, [*groups, "_at"], "_a_", q.facts).drop("_at")
    return finish(out, q)


def blocked_prefix_agg(q: NestedWindowQuery, width: float | None = None, lowest: float = 0) -> DataFrame:
    """A running aggregate in blocks of the order value: whole blocks before a row's own are summed once for each block,
    and only rows of its own block are compared one by one. A large group costs its rows plus one block's a probe.

    width: of a block, in units of the order column (microseconds for timestamps); None: the column's range over the square root of
    its rows, from one aggregate, so that a probe meets about as many rows as there are blocks.
    """
    require("blocked_prefix_agg", q)
    item = q.item
    key, groups = item.order_by[0], list(item.partition_by)
    kind = q.source.schema[key.col].dataType
    number = F.expr(f"unix_micros(cast(`{key.col}` as timestamp))") if isinstance(kind, (T.TimestampType, T.TimestampNTZType)) else F.col(key.col)
    if width is None:
        low, high, n = q.source.select(number.cast("double").alias("x")).agg(F.min("x"), F.max("x"), F.count("x")).first()
        lowest, width = (low, max((high - low) / max(1.0, n**0.5), 1e-9)) if n else (0, 1.0)
        whole = not isinstance(kind, (T.FloatType, T.DoubleType, T.DecimalType))
        width = max(1.0, width) if whole else width
    if not key.asc:
        number, lowest = -number, -lowest
    null_block = F.lit(-(1 << 62)) if key.nulls_lead else F.lit(1 << 62)
    block = F.coalesce(F.floor((number - F.lit(lowest)) / F.lit(width)).cast("long"), null_block)
    source = touched(q, q.source, item).withColumn("_block", block)
    df = (q.source.where(q.carried) if q.carried else q.source).withColumn("_block", block)
    arg = F.col(item.arg) if item.arg else F.lit(1)
    part = {"sum": F.sum(arg), "count": F.count(arg), "count_star": F.count(F.lit(1)), "min": F.min(arg), "max": F.max(arg), "avg": F.sum(arg)}[item.func]
    join = {"min": F.min, "max": F.max}.get(item.func, F.sum)
    both = {"min": F.least, "max": F.greatest}.get(item.func, lambda a, b: F.when(a.isNull(), b).when(b.isNull(), a).otherwise(a + b))
    blocks = source.groupBy(*groups, "_block").agg(part.alias("_part"), F.count(arg).alias("_n"))
    w = Window.partitionBy(*groups).orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)
    sums = blocks.select(*renamed(blocks, [*groups, "_block"], "_g_"), join("_part").over(w).alias("_before"), F.sum("_n").over(w).alias("_n_before"))
    token, largest = sort_token(q.source, item.order_by)
    probes = df.select(*dict.fromkeys([*groups, "_block", key.col])).distinct()
    probes = probes.withColumn("_own", token).withColumnsRenamed({c: f"_p_{c}" for c in (*groups, "_block", key.col)})
    peers = source.select(*dict.fromkeys([*groups, "_block"]), token.alias("_tok"), arg.alias("_val"))
    on = same_group([*groups, "_block"], "_p_", q.facts) & before(F.col("_tok"), F.col("_own"), largest)
    own_part = {"sum": F.sum("_val"), "avg": F.sum("_val"), "count": F.count("_val"), "count_star": F.count("_val"), "min": F.min("_val"), "max": F.max("_val")}[item.func]
    own = probes.join(peers, on).groupBy(*[f"_p_{c}" for c in (*groups, "_block", key.col)]).agg(own_part.alias("_mine"), F.count("_val").alias("_n_mine"))
    names = list(dict.fromkeys([*groups, "_block", key.col]))
    out = null_safe_join(df, own, names, "_p_", q.facts)
    out = null_safe_join(out, sums, [*groups, "_block"], "_g_", q.facts)
    total = both(F.col("_before"), F.col("_mine"))
    if item.func == "avg":
        count = F.coalesce("_n_before", F.lit(0)) + F.col("_n_mine")
        total = F.when(count > 0, total / count)
    out = out.withColumn(item.alias, total).drop("_block", "_mine", "_n_mine", "_before", "_n_before")
    if q.test:
        out = out.where(test_condition(item.alias, q.test))
    return finish(out, q)


def positional(df: DataFrame, func: str, arg, partition_by: tuple[str, ...], order_by, ties: tuple[str, ...] = (), offset: int = 1, alias: str = "w") -> DataFrame:
    """Functions of a row's place by a self-join or arithmetic on places: lead, lag, ntile, percent_rank, cume_dist,
    first_value, last_value, nth_value (the last three over the whole group)."""
    groups = list(partition_by)
    w = Window.partitionBy(*groups).orderBy(*order_columns(order_by), *[F.col(c) for c in ties])
    placed = df.withColumn("_at", F.row_number().over(w))
    if func in ("lead", "lag"):
        step = offset if func == "lead" else -offset
        peers = placed.select(*renamed(placed, groups, "_g_"), (F.col("_at") - step).alias("_g__at"), F.col(arg).alias(alias))
        on = reduce(lambda a, b: a & b, [F.col(c).eqNullSafe(F.col(f"_g_{c}")) for c in [*groups, "_at"]])
        return placed.join(peers, on, "left").drop(*[f"_g_{c}" for c in groups], "_g__at", "_at")
    token, largest = sort_token(df, order_by)
    order = F.struct(token.alias("t"), *[F.col(c) for c in ties])
    if func in ("first_value", "last_value"):
        low = (func == "first_value") != largest
        ends = df.groupBy(*groups).agg((F.min_by if low else F.max_by)(F.struct(arg), order)[arg].alias(alias))
    elif func == "nth_value":
        ends = placed.where(F.col("_at") == offset).select(*groups, F.col(arg).alias(alias))
    else:
        ends = df.groupBy(*groups).agg(F.count("*").alias("_n"))
    ends = ends.select(*renamed(ends, groups, "_g_"), *[c for c in ends.columns if c not in groups])
    on = reduce(lambda a, b: a & b, [F.col(c).eqNullSafe(F.col(f"_g_{c}")) for c in groups], F.lit(True))
    out = placed.join(ends, on, "left").drop(*[f"_g_{c}" for c in groups])
    if func == "ntile":
        size, rest = F.floor(F.col("_n") / int(arg)), F.col("_n") % int(arg)
        long_ = rest * (size + 1)
        at = F.col("_at") - 1
        out = out.withColumn(alias, F.when(at < long_, F.floor(at / (size + 1))).otherwise(rest + F.floor((at - long_) / F.greatest(size, F.lit(1)))).cast("int") + 1)
    elif func in ("percent_rank", "cume_dist"):
        counts = df.select(*groups, token.alias("_tok")).groupBy(*groups, "_tok").agg(F.count("*").alias("_same"))
        cw = Window.partitionBy(*groups).orderBy(F.col("_tok").desc() if largest else F.col("_tok").asc())
        upto = counts.withColumn("_upto", F.sum("_same").over(cw.rowsBetween(Window.unboundedPreceding, 0)))
        upto = upto.select(*renamed(upto, [*groups, "_tok"], "_c_"), "_same", "_upto")
        cond = reduce(lambda a, b: a & b, [F.col(c).eqNullSafe(F.col(f"_c_{c}")) for c in [*groups, "_tok"]])
        out = out.withColumn("_tok", token).join(upto, cond)
        below = F.col("_upto") - F.col("_same")
        value = F.when(F.col("_n") > 1, below / (F.col("_n") - 1)).otherwise(0.0) if func == "percent_rank" else F.col("_upto") / F.col("_n")
        out = out.withColumn(alias, value)
    return out.select(*df.columns, alias)
