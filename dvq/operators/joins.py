"""Distinct values over joins along foreign keys."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..functions.hashing import LevelHash
from .build import two_phase
from .synopsis import DistinctSynopsis

BROADCAST_ROWS = 2_000_000  # a synopsis of up to this budget goes to the dimension's tasks


def joined(fact: DataFrame, dims: list[tuple[DataFrame, str, str]]) -> DataFrame:
    """fact with each dimension along (its table, foreign key, primary key); every fact row matches once."""
    for table, fk, pk in dims:
        fact = fact.join(table, F.col(fk) == F.col(pk))
    return fact


def count_distinct(syn: DistinctSynopsis, dims: list[tuple[DataFrame, str, str]], pred) -> DataFrame:
    """The query with the synopsis in the fact table's place, as accurate as without a join."""
    rows = syn.rows if syn.meta.budget > BROADCAST_ROWS else F.broadcast(syn.rows)
    got = joined(rows, dims).where(F.expr(pred) if isinstance(pred, str) else pred).agg(F.countDistinct(*syn.meta.target).alias("sampled"))
    return got.select((F.col("sampled") * F.lit(syn.scale)).alias("estimate"), F.lit(syn.meta.cur_level).alias("cur_level"), "sampled")


def join_synopsis(fact: DataFrame, dims: list[tuple[DataFrame, str, str]], target, budget: int, cap: int | None, h: LevelHash, row_key: list[str]) -> DistinctSynopsis:
    """A synopsis of the fact rows with all their dimensions' columns: joined once, at the build."""
    return two_phase(joined(fact, dims), target, budget, cap, h, row_key)
