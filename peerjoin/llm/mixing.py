"""Mixing sources to target weights: iterative proportional fitting of token weights, then sampling by calibrated odds.

Tokens are summed over cells (source, lang, topic) with map-side partials and raked: weights are scaled to each target
marginal in turn until all hold. Labels are numbered by Spark. Up to `most_cells` cells are raked on the driver, which sees numbers alone; more of them stay a
table, where each scaling is an aggregate by label. Both take the same steps and sum whole numbers, and all else is one code, so that the odds are the same to the
last bit whichever is taken, whatever the labels' bytes. A document is kept with probability c * weight
of its cell. c is the largest that leaves every probability at 1 or below (or less, if `budget` asks for a smaller share), so
that no cell is cut off and the expected tokens kept meet all target marginals. The draw is a hash of doc_id and text, so a
rerun keeps the same documents. `shares` gives the target, expected and achieved share of each label.

Target marginals default to the data's own shares raised to a power and renormalised (1 leaves them, 0 levels them);
other targets can be given as shares. The topic of a text is its form, told by native functions: table, list, noise,
long or plain prose. Tokens are runs of characters other than space, tab, LF, VT, FF and CR.

Defined cases: null labels form a label of their own; a null or empty text has no tokens, weighs nothing in the
marginals and is kept with its cell's probability (1 where the cell has no tokens). Target labels that the data lacks
are dropped and the others rescaled; data labels without a target get weight 0. Repeated rows share one draw. Columns with
names of results are kept, the results then get a name with `_` behind. Very long texts are read whole. An empty table gives
no rows.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import forget, spare_name, table, unit_hash, written

NULL = "(null)"
MARGINS = ("source", "lang", "topic")
#: Rounds of raking at most, and the greatest error of a share at which it ends: the same for raking on the driver and as tables.
ROUNDS, CLOSE = 200, 1e-9


def _occurrences(text: Column, char: str) -> Column:
    """How often an ASCII character occurs, from byte lengths alone."""
    return F.octet_length(text) - F.octet_length(F.replace(text, F.lit(char), F.lit("")))


def n_tokens(text: Column) -> Column:
    """Runs of characters other than space, tab, LF, VT, FF and CR: each becomes one byte along with the space after it."""
    marks = F.regexp_replace(F.coalesce(text, F.lit("")), r"[^\x20\x09-\x0D]++[\x20\x09-\x0D]*+", "x")
    return F.octet_length(F.ltrim(marks, F.lit(" \t\n\x0b\x0c\r"))).cast("long")


def topic(text: Column) -> Column:
    text = F.coalesce(text, F.lit(""))
    size = F.greatest(F.length(text), F.lit(1))
    count = lambda *chars: sum((_occurrences(text, c) for c in chars[1:]), _occurrences(text, chars[0]))
    return (
        F.when(count("|") * 50 > size, "table")
        .when(count("*", "#", "$", "%", "&") * 20 > size, "noise")
        .when(count("\n") * 40 > size, "list")
        .when(size > 5000, "long")
        .otherwise("prose")
    )


def _grain(total: float) -> float:
    """A power of two that makes weighted tokens large whole numbers, whose sum is below 2**61 and the same in any order."""
    return 2.0 ** (61 - max(0, math.frexp(total)[1]))


def label_factors(tokens: np.ndarray, labels: list[np.ndarray], targets: list[np.ndarray], grain: float, rounds: int = ROUNDS, close: float = CLOSE) -> list[np.ndarray]:
    """For each margin a factor a label, such that tokens weighted by them have shares that meet each margin's targets. labels: index of each cell's label.

    The greatest factor of a margin is 1: shares are what counts, and without this, targets that can't all hold would shrink the weights without end.
    """
    factors = [np.ones(len(t)) for t in targets]
    for _ in range(rounds):
        off = 0.0
        for k, (own, target) in enumerate(zip(labels, targets)):
            sums = np.zeros(len(target), np.int64)
            np.add.at(sums, own, np.floor(tokens * _weights(labels, factors) * grain).astype(np.int64))
            now = sums / max(1, int(sums.sum()))
            off = max(off, float(np.abs(now - target).max(initial=0)))
            factor = factors[k] * np.divide(target, now, out=(target > 0).astype(float), where=now > 0)
            factors[k] = factor / (factor.max(initial=0) or 1.0)
        if off < close:
            break
    return factors


def _weights(labels: list[np.ndarray], factors: list[np.ndarray]) -> np.ndarray:
    out = factors[0][labels[0]]
    for own, factor in zip(labels[1:], factors[1:]):
        out = out * factor[own]
    return out


def rake(tokens: np.ndarray, labels: list[np.ndarray], targets: list[np.ndarray], rounds: int = ROUNDS, close: float = CLOSE) -> np.ndarray:
    """Weights of cells, each the product of its labels' factors."""
    return _weights(labels, label_factors(tokens, labels, targets, _grain(float(tokens.sum())), rounds, close))


def _scale(most: float, kept: int, grain: float, total: float, budget: float) -> float:
    """c, by which the greatest weight reaches 1, or less where the share budget of all tokens asks for less."""
    return min(1 / most, budget * total / max(kept / grain, 1e-300))


def _goals(cells: DataFrame, margin: str, total: float, given: dict[str, float] | None, power: float) -> DataFrame:
    """margin, goal: target share of each label. By Spark at every size: powers and the decimal sum are then the same everywhere."""
    now = cells.groupBy(margin).agg((F.sum("tokens") / F.lit(max(total, 1e-300))).alias("now"))
    if given:
        top = max(given.values()) or 1.0
        wanted = cells.sparkSession.createDataFrame(pa.table({margin: pa.array(list(given), pa.string()), "raw": pa.array([v / top for v in given.values()], pa.float64())}))
        now = now.join(wanted, margin, "left")
    raw = now.select(margin, F.when(F.col("now") > 0, F.coalesce("raw", F.lit(0.0)) if given else F.pow("now", F.lit(power))).otherwise(0.0).alias("raw"))
    every = raw.agg(F.sum(F.col("raw").cast("decimal(38,20)")).cast("double").alias("every"))
    return raw.join(F.broadcast(every)).select(margin, (F.col("raw") / F.greatest("every", F.lit(1e-300))).alias("goal"))


def _label(name: str) -> Column:
    return F.coalesce(F.col(name).cast("string"), F.lit(NULL))


def cell_odds(docs: DataFrame, power: float = 0.9, budget: float = 0.8, targets: dict[str, dict[str, float]] | None = None, most_cells: int = 500_000) -> DataFrame:
    """source, lang, topic, tokens, weight, odds: a row for each cell. most_cells decides where the rounds are run, never what they give."""
    cells = docs.select(_label("source").alias("source"), _label("lang").alias("lang"), topic(F.col("text")).alias("topic"), n_tokens(F.col("text")).alias("tokens")).groupBy(*MARGINS).agg(F.sum("tokens").cast("double").alias("tokens"))
    named = written(cells, "cells")
    total = float(named.agg(F.sum(F.col("tokens").cast("long"))).first()[0] or 0)
    grain = _grain(total)
    # Labels are numbered once and stay in Spark: no text of theirs is compared or rebuilt elsewhere, whatever its bytes.
    goals = {m: written(_goals(named, m, total, (targets or {}).get(m), power).withColumn(f"i_{m}", F.monotonically_increasing_id()), "goals") for m in MARGINS}
    cells = named
    for m in MARGINS:
        cells = cells.join(goals[m].select(m, f"i_{m}"), m)
    cells = written(cells, "cells")
    forget(named)
    raked = _raked_on_driver if cells.count() <= most_cells else _raked_as_table
    found = written(_weighted(cells, raked(cells, goals, grain)).select(*MARGINS, "tokens", "weight"), "weights")
    forget(cells)
    most, kept = found.agg(F.max(F.when(F.col("tokens") > 0, F.col("weight"))), F.sum(_part(grain))).first()
    if not most:
        return found.withColumn("odds", F.lit(1.0))
    c = _scale(most, kept, grain, total, budget)
    return found.withColumn("odds", F.when(F.col("tokens") > 0, F.least(F.lit(1.0), F.lit(c) * F.col("weight"))).otherwise(1.0))


def _weighted(cells: DataFrame, factors: dict[str, DataFrame]) -> DataFrame:
    for m in MARGINS:
        cells = cells.join(factors[m].select(f"i_{m}", f"f_{m}"), f"i_{m}")
    return cells.withColumn("weight", F.col("f_source") * F.col("f_lang") * F.col("f_topic"))


def _part(grain: float) -> Column:
    """Weighted tokens as whole numbers."""
    return F.floor(F.col("tokens") * F.col("weight") * F.lit(grain))


def _raked_on_driver(cells: DataFrame, goals: dict[str, DataFrame], grain: float) -> dict[str, DataFrame]:
    """Factors by label's number. The driver gets numbers alone, 32 bytes a cell."""
    rows = cells.select("tokens", *(f"i_{m}" for m in MARGINS)).toArrow()
    numbers, labels, wanted = [], [], []
    for m in MARGINS:
        goal = goals[m].select(f"i_{m}", "goal").toArrow().sort_by(f"i_{m}")
        numbers.append(goal.column(0).to_numpy())
        wanted.append(goal.column(1).to_numpy())
        labels.append(np.searchsorted(numbers[-1], rows.column(f"i_{m}").to_numpy()))
    factors = label_factors(rows.column("tokens").to_numpy(), labels, wanted, grain)
    return {m: cells.sparkSession.createDataFrame(pa.table({f"i_{m}": number, f"f_{m}": factor})) for m, number, factor in zip(MARGINS, numbers, factors)}


def _raked_as_table(cells: DataFrame, goals: dict[str, DataFrame], grain: float, rounds: int = ROUNDS, close: float = CLOSE) -> dict[str, DataFrame]:
    """The same for any number of cells, to the last bit: factors by label are tables, joined to the cells for each scaling."""
    kept_in = {m: written(goals[m].select(f"i_{m}", "goal", F.lit(1.0).alias(f"f_{m}")), "factors") for m in MARGINS}
    factors = dict(kept_in)
    for _ in range(rounds):
        off = 0.0
        for m in MARGINS:
            sums = written(_weighted(cells, factors).groupBy(f"i_{m}").agg(F.sum(_part(grain)).alias("now")), "sums")
            every = max(1, sums.agg(F.sum("now")).first()[0] or 0)
            now = factors[m].join(sums, f"i_{m}").withColumn("now", F.col("now") / F.lit(every))
            step = F.when(F.col("now") > 0, F.col("goal") / F.col("now")).otherwise((F.col("goal") > 0).cast("double"))
            found = written(now.withColumn(f"f_{m}", F.col(f"f_{m}") * step), "factors")
            far, most = found.agg(F.max(F.abs(F.col("now") - F.col("goal"))), F.max(f"f_{m}")).first()
            off = max(off, far or 0.0)
            forget(sums)
            forget(kept_in[m])
            kept_in[m], factors[m] = found, found.select(f"i_{m}", "goal", (F.col(f"f_{m}") / F.lit(most or 1.0)).alias(f"f_{m}"))
        if off < close:
            break
    return factors


def mix(docs: DataFrame, seed: str = "mix", most_cells: int = 500_000, **how) -> DataFrame:
    """docs with _topic, _tokens, _odds and _kept added (names with `_` behind where docs has them); every row is given."""
    source, lang, form, tokens, odds, kept = spare_name(docs, "mix_source", "mix_lang", "_topic", "_tokens", "_odds", "_kept")
    cells = cell_odds(docs, most_cells=most_cells, **how).select(F.col("source").alias(source), F.col("lang").alias(lang), F.col("topic").alias(form), F.col("odds").alias(odds))
    marked = docs.withColumns({source: _label("source"), lang: _label("lang"), form: topic(F.col("text")), tokens: n_tokens(F.col("text"))})
    # A table raked on the driver has most_cells rows at most; a larger one is left to Spark's own choice of join.
    joined = marked.join(F.broadcast(cells) if cells.count() <= most_cells else cells, [source, lang, form], "left")
    draw = unit_hash(F.lit(seed), F.col("doc_id"), F.coalesce("text", F.lit("")))
    return joined.withColumn(kept, draw < F.col(odds)).select(*docs.columns, form, tokens, odds, kept)


def shares(docs: DataFrame, **how) -> DataFrame:
    """margin, label, target, expected, achieved: shares of the tokens kept, by label."""
    plain = docs.select("doc_id", "text", "source", "lang")
    power, targets = how.get("power", 0.9), how.get("targets") or {}
    cells, mixed = cell_odds(plain, **how), mix(plain, **how)
    out = None
    for m in MARGINS:
        had = cells.groupBy(F.col(m).alias("label")).agg(F.sum("tokens").alias("had"), F.sum(F.col("tokens") * F.col("odds")).alias("e"))
        got = mixed.where("_kept").groupBy((F.col("_topic") if m == "topic" else _label(m)).alias("label")).agg(F.sum("_tokens").alias("g"))
        given = F.create_map(*[F.lit(x) for kv in targets[m].items() for x in kv])[F.col("label")] if targets.get(m) else F.pow("had", F.lit(power))
        rows = had.join(got, "label", "left").withColumn("goal", F.when(F.col("had") > 0, F.coalesce(given, F.lit(0.0))).otherwise(0.0))
        every = Window.partitionBy()
        one = rows.select(F.lit(m).alias("margin"), "label", *[(F.coalesce(F.col(c), F.lit(0)) / F.sum(c).over(every)).alias(n) for c, n in (("goal", "target"), ("e", "expected"), ("g", "achieved"))])
        out = one if out is None else out.unionByName(one)
    return out


def keep_mix(docs: DataFrame, **how) -> DataFrame:
    """The rows of docs that are drawn, with all their columns."""
    kept = spare_name(docs, "_kept")[0]
    return mix(docs, **how).where(F.col(kept)).select(*docs.columns)


def op9_mixing(spark, sf_dir: str) -> DataFrame:
    mixed = mix(table(spark, sf_dir, "documents").select("doc_id", "text", "source", "lang"))
    return mixed.select("doc_id", F.col("_topic").alias("topic"), F.col("_tokens").alias("n_tokens"), F.col("_odds").alias("odds"), F.col("_kept").alias("kept"))
