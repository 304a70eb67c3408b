"""Fits the cost model to measured times: weights of its terms, and what each strategy takes beyond them."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import fields

import numpy as np

from .choose import Cost

TERMS = tuple(f.name for f in fields(Cost))


def fit_weights(costs: Sequence[Cost], seconds: Sequence[float], rounds: int = 4000) -> dict[str, float]:
    """Weights of 0 or more that make the weighted terms meet the seconds in relative error, by coordinate descent."""
    y = np.array(seconds, float)
    x = np.array([[getattr(c, t) for t in TERMS] for c in costs], float) / y[:, None]
    scale = np.maximum(np.abs(x).max(axis=0, initial=0), 1e-300)
    x = x / scale
    w = np.zeros(len(TERMS))
    off = x @ w - 1
    for _ in range(rounds):
        for k in range(len(TERMS)):
            size = x[:, k] @ x[:, k]
            if size > 0:
                new = max(0.0, w[k] - x[:, k] @ off / size)
                off += (new - w[k]) * x[:, k]
                w[k] = new
    return {t: float(v / s) for t, v, s in zip(TERMS, w, scale)}


def fit_factors(strategies: Sequence[str], costs: Sequence[Cost], seconds: Sequence[float], weights: dict[str, float]) -> dict[str, float]:
    """For each strategy the geometric mean of measured over weighted seconds."""
    off: dict[str, list[float]] = {}
    for s, c, t in zip(strategies, costs, seconds):
        off.setdefault(s, []).append(float(np.log(t / max(1e-12, sum(weights[x] * getattr(c, x) for x in TERMS)))))
    return {s: float(np.exp(np.mean(v))) for s, v in off.items()}
