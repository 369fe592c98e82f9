"""Tail probabilities."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd


def poisson_tail(k: int, mean: float) -> float:
    """Probability of k events or more where `mean` are expected."""
    if k <= 0:
        return 1.0
    if mean <= 0:
        return 0.0
    log_first = k * math.log(mean) - mean - math.lgamma(k + 1)
    if k > mean:
        term, total, i = 1.0, 1.0, k
        while term > 1e-17 * total:
            i += 1
            term *= mean / i
            total += term
        return min(1.0, math.exp(log_first) * total)
    term, total, i = 1.0, 0.0, k
    while i > 0 and (term > 1e-17 * max(total, 1e-300)):
        term *= i / mean
        total += term
        i -= 1
    return max(0.0, 1.0 - math.exp(log_first) * total)


def binomial_tail(k: int, n: int, p: float) -> float:
    """Probability of k successes or more in n trials."""
    if k <= 0:
        return 1.0
    if k > n or p <= 0:
        return 0.0
    if p >= 1:
        return 1.0
    log_first = math.lgamma(n + 1) - math.lgamma(k + 1) - math.lgamma(n - k + 1) + k * math.log(p) + (n - k) * math.log1p(-p)
    if k > n * p:
        term, total, i = 1.0, 1.0, k
        while i < n and term > 1e-17 * total:
            term *= (n - i) / (i + 1) * p / (1 - p)
            total += term
            i += 1
        return min(1.0, math.exp(log_first) * total)
    term, total, i = 1.0, 0.0, k
    while i > 0 and term > 1e-17 * max(total, 1e-300):
        term *= i / (n - i + 1) * (1 - p) / p
        total += term
        i -= 1
    return max(0.0, 1.0 - math.exp(log_first) * total)


def tail_series(kind: str):
    """A pandas function (observed, expected, trials) -> tail probabilities; equal arguments are computed once."""

    def tails(observed: pd.Series, expected: pd.Series, trials: pd.Series) -> pd.Series:
        seen: dict[tuple, float] = {}
        out = np.empty(len(observed))
        for i, key in enumerate(zip(observed.tolist(), expected.tolist(), trials.tolist())):
            if key not in seen:
                k, mean, n = key
                seen[key] = binomial_tail(int(k), int(n), mean / n if n else 0.0) if kind == "binomial" else poisson_tail(int(k), mean)
            out[i] = seen[key]
        return pd.Series(out)

    return tails
