"""Answering a declared distinct-values query from a synopsis instead of its table."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, functions as F

from ..operators import joins
from ..operators.synopsis import DistinctSynopsis
from .catalog import Catalog


@dataclass(frozen=True)
class DistinctQuery:
    """count(distinct target) from table [join dims] where pred [group by keys]."""

    target: tuple[str, ...]
    pred: str = "true"
    keys: tuple[str, ...] = ()
    dims: list = field(default_factory=list)


def exact(query: DistinctQuery, table: DataFrame) -> DataFrame:
    return joins.joined(table, query.dims).where(query.pred).groupBy(*query.keys).agg(F.countDistinct(*query.target).cast("double").alias("answer"))


def answer(query: DistinctQuery, catalog: Catalog, table: DataFrame) -> DataFrame:
    """From the synopsis of the target, with the predicate decided after sampling; from the table if there is none."""
    syn: DistinctSynopsis | None = catalog.by_target.get(tuple(sorted(query.target)))
    if syn is None:
        return exact(query, table)
    got = joins.joined(syn.rows, query.dims).where(query.pred).groupBy(*query.keys).agg(F.countDistinct(*query.target).alias("k"))
    return got.select(*query.keys, (F.col("k") * F.lit(float(syn.scale))).alias("answer"))
