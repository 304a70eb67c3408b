"""Choosing a strategy: closed-form costs, the policies that are compared, and an account of the choice."""

from __future__ import annotations

import math
from dataclasses import asdict, astuple, dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..measures import best_of, plan_shape, timed
from ..operators import peers, ranks, windows
from .facts import Stats, collect_stats
from .legality import applicable, refusals
from .spec import RANKS, NestedWindowQuery, Unsupported

RUN = {
    "sort_window": windows.sort_window,
    "sort_window_pure": lambda q: windows.sort_window(q, group_limit=False),
    "restricted_window": windows.restricted_window,
    "group_extreme": ranks.group_extreme,
    "group_argmin": ranks.group_argmin,
    "group_nth": ranks.group_nth,
    "key_topn": ranks.key_topn,
    "row_topn": ranks.row_topn,
    "peer_agg": peers.peer_agg,
    "rows_frame_join": peers.rows_frame_join,
    "blocked_prefix_agg": peers.blocked_prefix_agg,
}
POLICIES = ("linear", "selfjoin", "cost", "rule", "oracle", "adaptive")


#: Seconds for each unit of a cost's terms, fitted by calibrate.py to half of bench.py's settings (500,000 cached rows, 8 threads). The grid
#: holds no window that one task takes alone, so "lone" is not fitted: it is eight comparisons a row.
WEIGHTS = {"scan": 1.19e-8, "shuffle": 6.8e-9, "work": 1.28e-7, "lone": 1e-6, "stages": 0.126}
#: What a strategy takes beyond its terms, fitted likewise; one that was not measured counts as the dearest. A
#: restricted window is the same window behind a semi-join: it takes the window's factor (0.87 fitted where conditions leave few groups).
FACTORS: dict[str, float] = {"sort_window": 1.0, "sort_window_pure": 1.72, "group_nth": 3.25, "key_topn": 1.86, "group_extreme": 2.03, "group_argmin": 2.53, "peer_agg": 1.35, "restricted_window": 1.0}


@dataclass(frozen=True)
class Cost:
    """scan: bytes read. shuffle: bytes moved. work: rows times comparisons (all three a task's share). lone: rows that one task must
    take alone. stages: exchanges and scans that wait for each other, which is what small inputs pay for."""

    scan: float
    shuffle: float
    work: float
    lone: float = 0.0
    stages: float = 0.0

    @property
    def total(self) -> float:
        return sum(WEIGHTS[name] * value for name, value in asdict(self).items())


def estimate(q: NestedWindowQuery, strategy: str, s: Stats) -> Cost:
    log = lambda n: math.log2(max(2, n))
    scan = s.n * s.width * (5 if q.facts.expensive else 1)
    narrow = s.n * s.key_width * (5 if q.facts.expensive else 1)
    lone = s.n if not q.item.partition_by and q.item.order_by else s.g if s.g > 2 * s.n / s.tasks else 0
    n_test = min(q.test.n, 1000) if q.test else 0
    limited = q.test is not None and q.item.func in RANKS
    few = lambda rows: min(s.n, s.tasks * s.d * rows)
    fits = lambda rows: rows * s.key_width <= s.broadcast_limit
    # A small side is broadcast; else both sides are moved and sorted.
    moved = lambda rows: rows * s.key_width + (0 if fits(rows) else s.n * s.width)
    sorted_ = lambda rows: 0 if fits(rows) else s.n * log(s.n / s.tasks)

    def cost(scan: float, shuffle: float, work: float, lone: float, stages: int) -> Cost:
        return Cost(scan / s.tasks, shuffle / s.tasks, work / s.tasks, lone, stages)

    if strategy == "sort_window_pure" or (strategy == "sort_window" and not limited):
        return cost(scan, s.n * s.width, s.n * log(s.n / s.tasks), lone, 2)
    if strategy == "sort_window":
        return cost(scan, few(n_test) * s.width, s.n * log(s.n / s.tasks), 0, 2)
    if strategy == "restricted_window":
        return cost(scan + narrow, s.n_p * s.width + moved(s.d_p), s.n + s.n_p * log(s.n_p / s.tasks) + sorted_(s.d_p), min(lone, s.n_p), 4)
    if strategy == "group_extreme":
        return cost(scan + narrow, few(1) * s.key_width + moved(s.d), 2 * s.n + sorted_(s.d), 0, 3)
    if strategy == "group_argmin":
        return cost(scan, few(1) * s.width, 2 * s.n, 0, 2)
    if strategy == "group_nth":
        return cost(scan + narrow, few(n_test) * s.key_width + moved(s.d * n_test), s.n * log(n_test + 1) + s.n + sorted_(s.d * n_test), 0, 3)
    if strategy == "key_topn":
        return cost(scan + narrow, few(n_test) * s.key_width + moved(s.d * n_test), s.n * log(s.n / s.tasks) + s.n + sorted_(s.d * n_test), 0, 4)
    if strategy == "row_topn":
        return cost(scan + narrow, s.n * s.key_width + s.p * max(1, n_test) * s.key_width, s.n * log(s.n) + s.p * max(1, n_test), 0, 5)
    if strategy == "peer_agg":
        if not q.item.order_by:
            return cost(scan + narrow, s.p * s.width + min(s.n_p, s.tasks * s.d_p) * s.key_width, s.n + s.n_p, 0, 5)
        pairs = s.pairs if q.item.partition_by else s.p * s.n**0.5
        return cost(scan + narrow, (s.p + s.n_p) * s.key_width + s.p * s.width, s.n + pairs, 0, 6)
    if strategy == "blocked_prefix_agg":
        return cost(scan + 2 * narrow, 2 * (s.p + s.n_p) * s.key_width + s.p * s.width, 2 * s.n + s.p * max(1, s.g) ** 0.5, 0, 8)
    if strategy == "rows_frame_join":
        span = sum(abs(int(b)) for b in (q.item.frame.lo, q.item.frame.hi) if b is not None) + (s.g if None in (q.item.frame.lo, q.item.frame.hi) else 1)
        return cost(scan + narrow, s.n_p * s.width, s.n_p * log(s.n_p) + s.p * span, min(lone, s.n_p), 5)
    raise Unsupported(f"no cost for {strategy}")


def seconds(q: NestedWindowQuery, strategy: str, s: Stats) -> float:
    return FACTORS.get(strategy, max(FACTORS.values())) * estimate(q, strategy, s).total


def _order(q: NestedWindowQuery) -> list[str]:
    """The self-join that is preferred where several are legal: extreme, N-th, by key; never by row; peers for the rest."""
    return [x for x in ("group_extreme", "group_nth", "key_topn", "peer_agg", "rows_frame_join") if x in applicable(q)]


def choose(q: NestedWindowQuery, policy: str = "cost", stats: Stats | None = None) -> str:
    legal = [x for x in applicable(q) if x in RUN]
    if policy == "linear" or len(legal) == 1:
        return "sort_window"
    if policy in ("selfjoin", "rule"):
        first = next(iter(_order(q)), "sort_window")
        if policy == "rule":
            # A source that is dear to make is not read twice; peers pay only behind a condition that leaves few rows.
            if q.facts.expensive and first != "sort_window":
                return "sort_window"
            if first == "peer_agg":
                s = stats or collect_stats(q)
                return first if s.p * 50 < s.n else "sort_window"
        return first
    if policy == "oracle":
        # Every strategy runs over all rows; one that has taken longer than the best so far can't be the best and is stopped there.
        best, least = legal[0], float("inf")
        for x in sorted(legal, key="row_topn".__eq__):
            took, stopped = timed(lambda x=x: RUN[x](q), least)
            if not stopped and took < least:
                best, least = x, took
        return best
    s = stats or collect_stats(q)
    options = sorted((x for x in legal if x != "row_topn"), key=lambda x: seconds(q, x, s))
    return _by_pilot(q, options, s) if policy == "adaptive" else options[0]


#: The pilot of the adaptive policy takes one group in so many; strategies estimated at more than PILOT_RANGE times the least are not tried.
PILOT_SHARE, PILOT_RANGE = 16, 4.0


def _by_pilot(q: NestedWindowQuery, options: list[str], s: Stats) -> str:
    """The two strategies of least cost are timed on whole groups picked by hash; what each takes beyond its estimate there
    corrects its estimate for all rows. The pilot decides on the strategy alone: the result is worked out from all rows."""
    tried = [x for x in options[:2] if seconds(q, x, s) <= PILOT_RANGE * seconds(q, options[0], s)]
    if len(tried) < 2 or not q.item.partition_by:
        return options[0]
    small = q.but(source=q.source.where(F.pmod(F.xxhash64(*q.item.partition_by), F.lit(PILOT_SHARE)) == 0))
    few = collect_stats(small)
    if not few.n:
        return options[0]
    timed = {x: best_of(lambda x=x: RUN[x](small), 2)[0] / seconds(small, x, few) for x in tried}
    return min(tried, key=lambda x: timed[x] * seconds(q, x, s))


def evaluate(q: NestedWindowQuery, policy: str = "cost", stats: Stats | None = None) -> DataFrame:
    run = RUN[choose(q, policy, stats)]
    return windows.reapply_order(q, run) if q.final_order else run(q)


def explain_choice(q: NestedWindowQuery, stats: Stats | None = None) -> list[dict]:
    """A row for each strategy: whether it is legal, why not, its cost, and the operators of its plan with their numbers."""
    s = stats or collect_stats(q)
    why = refusals(q)
    picked = choose(q, "cost", s)
    rows = []
    for name in [*applicable(q), *why]:
        if name in RUN:
            cost = estimate(q, name, s) if name not in why else None
            rows.append({"strategy": name, "legal": name not in why, "reason": why.get(name), "picked": name == picked, **dict(zip(("scan", "shuffle", "work", "lone", "stages"), astuple(cost) if cost else (None,) * 5)), "total": seconds(q, name, s) if cost else None, "shape": plan_shape(RUN[name](q)) if cost else None})
    return rows
