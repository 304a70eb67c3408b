"""Times the headline queries at $BENCH_SF_DIR and the two grids on generated rows; prints one JSON line.

queries: seconds, best of $BENCH_RUNS, into the noop sink. grid: seconds of each strategy in each setting, null where the run was
stopped at $BENCH_LIMIT seconds. tables: mean times of always sorting, always joining, the better of both and the choice by cost, with
wrong choices, by grid, over settings that the weights were not fitted to (held_out) ; shares of stopped runs; ratios by share of distinct
groups and by bound. weights: fitted to the other settings. $BENCH_FULL=1 takes every share, both paddings and every bound;
$BENCH_CPUS=1 gives the grids on one thread, $BENCH_ROWS=10000000 the larger table, $BENCH_LAYOUTS=1 six layouts of the table.
"""

from __future__ import annotations

import json
import os
import time
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession

from peerjoin import measures as M
from peerjoin.plans import choose as C
from peerjoin.plans.calibrate import fit_factors, fit_weights
from peerjoin.plans.facts import collect_stats
from peerjoin.plans.spec import NestedWindowQuery, TableFacts, WindowItem, by, nested
from peerjoin.sources.tables import BOUNDS, DISTINCT_SHARES, grid_range, save_bucketed, save_clustered, shared_folder
from peerjoin.workloads import QUERIES

FOLDER = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
ROWS = int(os.environ.get("BENCH_ROWS", "1000000"))
RUNS = int(os.environ.get("BENCH_RUNS", "2"))
LIMIT = float(os.environ.get("BENCH_LIMIT", "6"))
FULL = os.environ.get("BENCH_FULL") == "1"
LAYOUTS = os.environ.get("BENCH_LAYOUTS") == "1"
HEADLINE = (
    "pergroup_sort_orders", "pergroup_extreme_orders", "rank_rank_eq1_lineitem_sort_window", "rank_rank_eq1_lineitem_group_extreme", "rank_rank_ltn_lineitem_sort_window", "rank_rank_ltn_lineitem_group_nth",
    "motive_linear_user_id", "motive_peer_agg_user_id", "motive_restricted_user_id", "tpch_q2_linear", "tpch_q2_extreme", "tpch_q15_linear", "tpch_q15_extreme", "tpch_q15_extreme_stored",
    "tpch_q17_linear", "tpch_q17_peer_agg", "tpch_q17_restricted", "aggsel_min_pbob_32_sort_window", "aggsel_min_pbob_32_peer_agg", "aggsel_min_pbob_32_restricted_window",
)
FACTS = TableFacts((frozenset(["a"]),), frozenset(["a", "b", "c"]))
#: The self-join that stands against the sort in each grid.
AGAINST = {"pergroup": "group_extreme", "nth5": "group_nth", "aggsel": "peer_agg"}


def layouts(source: DataFrame) -> Iterator[tuple[str, DataFrame]]:
    if not LAYOUTS:
        yield "cached", source
        return
    spark = source.sparkSession
    yield "none", source
    for name, cols in (("a", ("a",)), ("ab", ("a", "b")), ("ba", ("b", "a"))):
        yield name, save_clustered(source, shared_folder(spark, f"grid-{name}"), *cols)
    for name, sort in (("bucket_b", None), ("bucket_b_sorted_a", "a")):
        yield name, save_bucketed(source, f"grid_{name}", "b", int(CPUS), sort)


def settings() -> list[tuple[float, bool]]:
    if FULL:
        return [(share, padded) for share in DISTINCT_SHARES for padded in (False, True)]
    return [(0.001, False), (0.01, False), (0.1, False), (1, False), (10, False), (0.01, True), (1, True)]


def tests(source: DataFrame, padded: bool) -> Iterator[tuple[str, str, NestedWindowQuery, tuple[str, ...]]]:
    """grid, test, query, strategies."""
    carry = ("a", "b", "c", *(("padding",) if padded else ()))
    ranks = ("sort_window_pure", "sort_window", "group_nth", "key_topn")
    yield "pergroup", "w = 1", nested(source, carry, WindowItem("row_number", None, ("b",), by("a")), "w = 1", FACTS), (*ranks, "group_extreme", "group_argmin")
    yield "nth5", "w = 5", nested(source, carry, WindowItem("rank", None, ("b",), by("a")), "w = 5", FACTS), ranks
    for bound in BOUNDS if FULL else (1, 32, 2048):
        for shape, order in (("pb", ()), ("pbob", ("a",))):
            for func in ("min", "count_star") if FULL else ("min",):
                yield "aggsel", f"{func} {shape} {bound}", nested(source, carry, WindowItem(func, None if func == "count_star" else "a", ("b",), by(*order)), f"c < {bound}", FACTS), ("sort_window", "peer_agg", "restricted_window")


def grid(spark: SparkSession) -> list[dict]:
    """A row for each grid, setting and strategy."""
    rows, n = [], 0
    for share, padded in settings():
        source = grid_range(spark, ROWS, share, padded).cache()
        source.count()
        for layout, table in layouts(source):
            n += 1
            for name, test, q, strategies in tests(table, padded):
                stats = collect_stats(q)
                for s in strategies:
                    took, capped = M.best_of(lambda s=s, q=q: C.RUN[s](q), RUNS, LIMIT)
                    rows.append({"setting": n, "grid": name, "share": share, "padded": padded, "layout": layout, "test": test, "strategy": s, "s": took, "capped": capped, "cost": C.estimate(q, s, stats), "picked": C.choose(q, "cost", stats)})
        source.unpersist()
    return rows


def small_grid(spark: SparkSession) -> list[dict]:
    """Every tree of the per-group grid, also those that cost the square of a group, on fewer rows and to the limit."""
    rows = []
    for share in (0.01, 1, 10):
        source = grid_range(spark, ROWS // 50, share).cache()
        source.count()
        q = nested(source, ("a", "b", "c"), WindowItem("rank", None, ("b",), by("a")), "w = 1", FACTS)
        for s in ("sort_window", "group_extreme", "group_nth", "key_topn", "row_topn", "peer_agg"):
            took, capped = M.best_of(lambda s=s, q=q: C.RUN[s](q), 1, LIMIT)
            rows.append({"share": share, "strategy": s, "s": round(took, 3), "capped": capped})
        source.unpersist()
    return rows


def studied(spark: SparkSession, rows: list[dict], small: list[dict]) -> dict:
    usable = [r for r in rows if not r["capped"]]
    fitted = fit_weights([r["cost"] for r in usable if r["setting"] % 2], [r["s"] for r in usable if r["setting"] % 2])
    odd = [r for r in usable if r["setting"] % 2]
    factors = fit_factors([r["strategy"] for r in odd], [r["cost"] for r in odd], [r["s"] for r in odd], fitted)
    by_test: dict[tuple, dict[str, dict]] = {}
    for r in rows:
        by_test.setdefault((r["grid"], r["setting"], r["share"], r["padded"], r["layout"], r["test"]), {})[r["strategy"]] = r
    total = lambda r: factors.get(r["strategy"], 1.0) * sum(fitted[t] * getattr(r["cost"], t) for t in fitted)
    shipped, table, chosen = C.WEIGHTS, [], []
    for (name, setting, share, padded, layout, test), t in by_test.items():
        lin, sj = t["sort_window"], t[AGAINST[name]]
        table.append((name, float(share), test, lin["s"], sj["s"], lin["capped"] or sj["capped"], float(total(lin)), float(total(sj)), setting % 2 == 0))
        best = min(t.values(), key=total)
        chosen.append((name, setting % 2 == 0, lin["s"], min(r["s"] for r in t.values()), best["s"], t.get(lin["picked"], lin)["s"]))
    timings = spark.createDataFrame(table, "grid string, share double, test string, t_lin double, t_sj double, capped boolean, est_lin double, est_sj double, held_out boolean").cache()
    told = lambda df: [{k: round(v, 4) if isinstance(v, float) else v for k, v in r.asDict().items()} for r in df.collect()]
    several = {}
    for name in AGAINST:
        own = [c for c in chosen if c[0] == name and c[1]]
        several[name] = {k: round(sum(c[i] for c in own) / max(1, len(own)), 4) for i, k in ((2, "linear"), (3, "optimum"), (4, "cost"), (5, "cost_shipped_weights"))} | {"tests": len(own)}
    ratios = M.with_ratio(timings.where("not capped"))
    stopped = spark.createDataFrame([(r["strategy"], r["capped"]) for r in small], "strategy string, capped boolean")
    return {
        "sort_or_join": told(M.policy_table(timings.where("held_out"), ["grid"])),
        "all_strategies_held_out": several,
        "stopped_pct": told(M.timeout_pct(stopped, ["strategy"])),
        "stopped_pct_aggsel": told(M.timeout_pct(timings, ["grid"])),
        "ratio_by_share": told(M.curve(ratios, "share", ["grid"]).orderBy("grid", "share")),
        "ratio_by_bound": told(M.curve(ratios.where("grid = 'aggsel'"), "test", ["share"]).orderBy("share", "test")),
        "box": told(M.box_stats(ratios, ["grid"])),
        "times": told(M.box_stats(timings, ["grid"], "t_sj")),
        "weights_fitted": fitted,
        "factors_fitted": factors,
        "weights_shipped": shipped,
    }


def main() -> None:
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "16g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    began = time.perf_counter()
    times = {name: round(M.best_of(lambda n=name: QUERIES[n](spark, FOLDER), max(2, RUNS))[0], 3) for name in HEADLINE}
    rows, small = grid(spark), small_grid(spark)
    tables = studied(spark, rows, small)
    shown: dict[str, dict] = {}
    for r in rows:
        shown.setdefault(f"{r['grid']} {r['test']} share {r['share']}{' padded' * r['padded']}{'' if r['layout'] == 'cached' else ' ' + r['layout']}", {})[r["strategy"]] = None if r["capped"] else round(r["s"], 3)
    policies = {k: round(sum(v[k] * v["tests"] for v in tables["all_strategies_held_out"].values()) / max(1, sum(v["tests"] for v in tables["all_strategies_held_out"].values())), 4) for k in ("linear", "optimum", "cost", "cost_shipped_weights")}
    print(json.dumps({"metric": "sum of headline query seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": FOLDER.rpartition("sf")[2], "grid_rows": ROWS, "grid": shown, "small_grid": small, "policies": policies, "tables": tables, "wall": round(time.perf_counter() - began, 1)}))


if __name__ == "__main__":
    main()
