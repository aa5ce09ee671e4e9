"""Choosing the per-value cap and the row budget."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, functions as F

ZIPF_CAP, REAL_CAP, SESSION_CAP = 100, 50, 25  # settings of the published experiments


def cap_for(q: float | None, budget: int) -> int:
    """Cap for predicates of selectivity q and above: twice the inverse, and a fiftieth of the budget at most.
    Without predicates (q None) one row a value is best."""
    if q is None:
        return 1
    if not 0 < q <= 1:
        raise ValueError("a selectivity lies above 0 and up to 1")
    return max(1, min(math.floor(2 / q), budget // 50))


def cap_for_sessions(df: DataFrame, key: str) -> int:
    """One more than the largest session has rows, so that sessions stay whole."""
    most = df.groupBy(key).count().agg(F.max("count")).first()[0]
    return int(most or 0) + 1


def guarantee(eps: float, delta: float, q_tar: float, q_val: float, c1: float = 1.0, c2: float = 1.0) -> tuple[int, int]:
    """Cap and budget for a relative error eps with probability 1 - delta, up to the hidden constants c1 and c2."""
    if not (0 < eps <= 1 and 0 < delta < 1 and 0 < q_tar <= 1 and 0 < q_val <= 1):
        raise ValueError("all four parameters lie between 0 and 1")
    t = max(1, math.ceil(c1 * math.log(1 / delta) / q_val))
    return t, max(t + 2, math.ceil(c2 * t * math.log(1 / delta) / (q_tar * eps**2)))
