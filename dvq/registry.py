"""All registered queries of the engine and their SQL."""

from __future__ import annotations

from .plans import methods, oracles, surface, workloads


def queries() -> dict:
    found = methods.QUERIES | surface.QUERIES
    found |= {f"cmp_{n}": (lambda spark, sf, w=w: workloads.compare(spark, sf, w)) for n, w in (workloads.ALL | workloads.UNCHECKED).items()}
    return found


def oracle_sql() -> dict[str, str]:
    return methods.SQL | surface.SQL | {f"cmp_{n}": oracles.compare(w) for n, w in workloads.ALL.items()}
