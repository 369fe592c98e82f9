"""How many patterns of each size may stay, and the threshold that follows from it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


class BudgetExceeded(RuntimeError):
    """A run went beyond the rows or seconds it was given."""


def retention_budget(bits: float = 1e9, n_wids: int = 1) -> int:
    """Patterns whose bit arrays of n_wids bits fit into `bits`."""
    return int(bits // max(1, n_wids))


def from_cluster(spark: SparkSession, fraction: float = 0.3, bytes_per_posting: int = 40, postings_per_pattern: float = 1000.0) -> int:
    """Patterns that fit into a share of the executors' memory when window lists are stored sparsely, as rows."""
    conf = spark.sparkContext.getConf()
    text = conf.get("spark.executor.memory", conf.get("spark.driver.memory", "1g")).lower()
    unit = {"k": 2**10, "m": 2**20, "g": 2**30, "t": 2**40}.get(text[-1])
    size = int(float(text[:-1]) * unit) if unit else int(text)
    executors = max(1, int(conf.get("spark.executor.instances", "1")))
    return int(size * executors * fraction / (bytes_per_posting * postings_per_pattern))


def level_budget(i: int, l: int, k: int, M: int | None, w: int, previous: int, charge_postings: bool = True) -> int | None:
    """Patterns of size i that may stay while patterns of size l are sought; None: no bound. previous: how many of size i - 1 are kept.

    The index (w) and the patterns of two neighbouring sizes share M; the last size needs k only, which leaves the rest to the one before."""
    if i == l:
        return k
    if M is None:
        return None
    room = M - (w if charge_postings else 0)
    given = room // 2 if i < l - 1 else room - max(previous, k)
    if given <= 0:
        need = (w if charge_postings else 0) + (2 if i < l - 1 else max(previous, k) + 1)
        raise BudgetExceeded(f"a budget of {M} leaves nothing for size {i}; at least {need} is needed")
    return int(given)


def histogram(freqs: DataFrame, freq: str, theta0: float, step: float) -> dict[int, int]:
    """How many frequencies stand on each step of the threshold grid: one row per distinct step reaches the driver."""
    at = F.floor((F.col(freq) - F.lit(float(theta0))) / F.lit(float(step))).cast("long")
    return {r[0]: r[1] for r in freqs.filter(F.col(freq) >= theta0).groupBy(at.alias("s")).count().collect()}


def threshold_of(steps: dict[int, int], m: int | None, theta0: float, step: float) -> float:
    """The lowest grid threshold that leaves m patterns at most; raising it one step at a time, in any order, ends there too."""
    total = sum(steps.values())
    if m is None or total <= m:
        return theta0
    above, theta = 0, None
    for s in sorted(steps, reverse=True):
        if above + steps[s] > m:
            theta = theta0 + step * (s + 1)
            break
        above += steps[s]
    return theta0 if theta is None else theta


def adaptive_threshold(freqs: DataFrame, freq: str, m: int | None, theta0: float = 2, step: float = 1) -> float:
    return threshold_of(histogram(freqs, freq, theta0, step), m, theta0, step)
