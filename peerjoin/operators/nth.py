"""The N least (or greatest) order tokens of each group as one aggregate, NULL tokens included."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.spec import Unsupported


def bounded_nth(df: DataFrame, by: Sequence[str], token: Column, n: int, distinct: bool = False, largest: bool = False, impl: str = "topk", solid: bool = False) -> DataFrame:
    """by..., vals: the n first tokens of each group in order (fewer in smaller groups), repeats dropped if distinct.

    impl "topk": one scan by a JVM aggregate that keeps n tokens a group in a bounded queue, with map-side partials (distinct pairs first
    if repeats are dropped); solid says that no token is NULL. "sql": row_number <= n over the narrow (by, token), which Spark cuts to n rows a group and task before the
    shuffle. "arrow": each task keeps n tokens a key by vectorised sorts (it emits and starts anew beyond about `MOST_KEYS` rows kept), partials
    are merged by slice; single-column tokens of primitive type. "peel": n passes of min over what lies beyond the last.
    "collect": whole groups, for tests.
    """
    narrow = df.select(*by, token.alias("_tok"))
    if impl == "collect":
        vals = F.collect_list(F.struct("_tok"))
        return _cut(narrow.groupBy(*by).agg(vals.alias("vals")), by, n, distinct, largest)
    if impl == "topk":
        from pyspark.sql.internal import InternalFunction

        if distinct:
            narrow = narrow.distinct()
        if solid:
            # Tokens without NULL need no wrapper that keeps them.
            best = InternalFunction.collect_top_k(F.col("_tok"), n, not largest)
            vals = F.sort_array("vals", asc=not largest)
            return narrow.groupBy(*by).agg(best.alias("vals")).select(*by, (F.slice(F.array_distinct(vals) if distinct else vals, 1, n)).alias("vals"))
        best = InternalFunction.collect_top_k(F.struct("_tok"), n, not largest)
        return _cut(narrow.groupBy(*by).agg(best.alias("vals")), by, n, distinct, largest)
    if impl == "sql":
        if distinct:
            narrow = narrow.distinct()
        w = Window.partitionBy(*by).orderBy(F.col("_tok").desc() if largest else F.col("_tok").asc())
        top = narrow.withColumn("_nth", F.row_number().over(w)).where(F.col("_nth") <= n)
        return _cut(top.groupBy(*by).agg(F.collect_list(F.struct("_tok")).alias("vals")), by, n, distinct, largest)
    if impl == "peel":
        out, rest = None, narrow.distinct() if distinct else narrow.groupBy(*by, "_tok").agg(F.count("*").alias("_n"))
        best = F.max if largest else F.min
        levels = []
        for _ in range(n):
            level = rest.groupBy(*by).agg(best(F.struct("_tok")).alias("_best"))
            beyond = F.struct("_tok") < F.col("_best") if largest else F.struct("_tok") > F.col("_best")
            matched = rest.alias("r").join(level.select(*[F.col(c).alias(f"_p_{c}") for c in by], "_best"), _same(by))
            levels.append(matched.where(F.struct("_tok") == F.col("_best")).select(*by, "_tok", *([] if distinct else ["_n"])))
            rest = matched.where(beyond).select(*by, "_tok", *([] if distinct else ["_n"]))
        for level in levels:
            out = level if out is None else out.unionByName(level)
        if not distinct:
            out = out.withColumn("_i", F.explode(F.sequence(F.lit(1), F.least("_n", F.lit(n))))).drop("_i", "_n")
        return _cut(out.groupBy(*by).agg(F.collect_list(F.struct("_tok")).alias("vals")), by, n, distinct, largest)
    if impl == "arrow":
        return _by_arrow(narrow, by, n, distinct, largest)
    raise Unsupported(f"no such impl: {impl}")


def _same(by: Sequence[str]) -> Column:
    out = F.lit(True)
    for c in by:
        out = out & F.col(c).eqNullSafe(F.col(f"_p_{c}"))
    return out


def _cut(grouped: DataFrame, by: Sequence[str], n: int, distinct: bool, largest: bool) -> DataFrame:
    vals = F.array_distinct("vals") if distinct else F.col("vals")
    ordered = F.sort_array(vals, asc=not largest)
    return grouped.select(*by, F.transform(F.slice(ordered, 1, n), lambda x: x["_tok"]).alias("vals"))


MOST_KEYS = 200_000


def _by_arrow(narrow: DataFrame, by: Sequence[str], n: int, distinct: bool, largest: bool) -> DataFrame:
    by = list(by)
    fields = [f for f in narrow.schema.fields if f.name in by]
    kind = narrow.schema["_tok"].dataType.simpleString()
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in fields), f"_tok {kind}"])

    def partial(batches):
        import pyarrow as pa
        import pyarrow.compute as pc

        def cut(t: pa.Table) -> pa.Table:
            """The n first rows of each group: sorted by group and token, then those whose place in the group is under n."""
            t = t.combine_chunks()
            if distinct:
                t = t.group_by([*by, "_tok"]).aggregate([])
            t = t.take(pc.sort_indices(t, [*((c, "ascending") for c in by), ("_tok", "descending" if largest else "ascending")], null_placement="at_end" if largest else "at_start"))
            rows = np.arange(t.num_rows)
            fresh = np.zeros(t.num_rows, bool)
            fresh[:1] = True
            for c in by:
                code = pc.rank(t.column(c), tiebreaker="dense").to_numpy()
                fresh[1:] |= code[1:] != code[:-1]
            return t.filter(pa.array(rows - np.maximum.accumulate(np.where(fresh, rows, 0)) < n))

        held, size = [], 0
        for b in batches:
            held.append(pa.Table.from_batches([b]))
            size += b.num_rows
            if size > 4 * MOST_KEYS:
                held = [cut(pa.concat_tables(held))]
                size = held[0].num_rows
                if size > 2 * MOST_KEYS:
                    yield from held.pop().to_batches()
                    size = 0
        if held:
            yield from cut(pa.concat_tables(held)).to_batches()

    parts = narrow.select(*by, "_tok").mapInArrow(partial, schema)
    return _cut(parts.groupBy(*by).agg(F.collect_list(F.struct("_tok")).alias("vals")), by, n, distinct, largest)


def nth_low(df: DataFrame, by: Sequence[str], col: str, n: int, distinct: bool = False, impl: str = "topk") -> DataFrame:
    """by..., nth: the n-th least value of col (NULL counts as least), NULL also where the group is smaller; found tells which."""
    return _nth(bounded_nth(df, by, F.col(col), n, distinct, False, impl), by, n)


def nth_high(df: DataFrame, by: Sequence[str], col: str, n: int, distinct: bool = False, impl: str = "topk") -> DataFrame:
    return _nth(bounded_nth(df, by, F.col(col), n, distinct, True, impl), by, n)


def _nth(vals: DataFrame, by: Sequence[str], n: int) -> DataFrame:
    return vals.select(*by, F.get("vals", F.lit(n - 1)).alias("nth"), (F.size("vals") >= n).alias("found"))


def nth_low_udaf(n: int, distinct: bool = False, largest: bool = False):
    """nth_low (or nth_high) as a grouped-aggregate pandas UDF of doubles, NULL counting as least; NULL where there is no n-th value.

    Whole groups go to one Python task, so for small data alone.
    """
    import pandas as pd
    from pyspark.sql.functions import pandas_udf

    def nth(v: pd.Series) -> float:
        v = v.drop_duplicates() if distinct else v
        if len(v) < n:
            return None
        found = v.sort_values(ascending=not largest, na_position="last" if largest else "first").iloc[n - 1]
        return None if pd.isna(found) else float(found)

    nth.__annotations__ = {"v": pd.Series, "return": float}
    return pandas_udf(nth, "double")
