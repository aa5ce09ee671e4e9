"""Union of synopses with the same hash and cap."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F

from .build import bottom_t, full_counts
from .synopsis import DistinctSynopsis, choose_level


def merge(*syns: DistinctSynopsis) -> DistinctSynopsis:
    """The synopsis of the union of disjoint tables. Values with a history of capped deletions cannot be merged."""
    first = syns[0].meta
    same = lambda m: (m.target, m.kind, m.seed, m.bits, m.alpha, m.beta, m.cap, m.row_key, m.charge_counts)
    if any(same(s.meta) != same(first) for s in syns):
        raise ValueError("synopses to merge share target, hash, cap and row key")
    if any(s.meta.more.get("coins") for s in syns):
        raise ValueError("a synopsis with capped deletions takes rows through maintenance, not by merging")
    level = max(s.meta.cur_level for s in syns)
    raised = [s.raised(level) for s in syns]
    meta = first.with_(cur_level=level, budget=min(s.meta.budget for s in syns))
    per = reduce(lambda a, b: a.unionByName(b), [s.counts.select(*first.target, "_bucket", "_lvl", "n_rows") for s in raised])
    per = per.groupBy(*first.target).agg(F.first("_bucket").alias("_bucket"), F.first("_lvl").alias("_lvl"), F.sum("n_rows").alias("n_rows"))
    level = choose_level(per, meta)
    rows = reduce(lambda a, b: a.unionByName(b), [s.rows.drop("_slot") for s in raised]).where(F.col("_lvl") >= level)
    return DistinctSynopsis(bottom_t(rows, first.target, first.cap, first.row_key), full_counts(per.where(F.col("_lvl") >= level), first.target, first.cap), meta.with_(cur_level=level))
