"""Estimates from a synopsis: the same query on the kept rows, times a power of two."""

from __future__ import annotations

from statistics import NormalDist

from pyspark.sql import Column, DataFrame, functions as F

from .synopsis import DistinctSynopsis


def _cond(pred) -> Column:
    return F.expr(pred) if isinstance(pred, str) else pred



def count_distinct(syn: DistinctSynopsis, pred=None, on_target: bool = False) -> DataFrame:
    """estimate, cur_level, sampled, exact.

    pred None, or on_target (a predicate over the target's columns alone): the
    counts answer, without a row being read; the cap plays no part.
    """
    if pred is None or on_target:
        base = syn.counts if pred is None else syn.counts.where(_cond(pred))
        got = base.agg(F.count(F.lit(1)).alias("sampled"))
    else:
        got = syn.rows.where(_cond(pred)).agg(F.countDistinct(*syn.meta.target).alias("sampled"))
    return got.select((F.col("sampled") * F.lit(syn.scale)).alias("estimate"), F.lit(syn.meta.cur_level).alias("cur_level"), "sampled", F.lit(syn.meta.cur_level == 0 and (pred is None or on_target)).alias("exact_by_level"))


def count_distinct_by(syn: DistinctSynopsis, keys: list, pred=None) -> DataFrame:
    """Distinct values by group, each times the scale."""
    rows = syn.rows if pred is None else syn.rows.where(_cond(pred))
    return rows.groupBy(*keys).agg((F.countDistinct(*syn.meta.target) * F.lit(syn.scale)).alias("estimate"))


def ndv_histogram(syn: DistinctSynopsis, column: str, edges: list) -> DataFrame:
    """Distinct targets in each bucket [edge, next edge) of a column; the last bucket holds its upper edge."""
    bucket = F.lit(None).cast("int")
    for i, lo in enumerate(edges[:-1]):
        bucket = F.when(F.col(column) >= lo, F.lit(i)).otherwise(bucket) if i else F.when(F.col(column) >= lo, F.lit(0))
    rows = (syn.counts if [column] == syn.meta.target else syn.rows).where((F.col(column) >= edges[0]) & (F.col(column) <= edges[-1]))
    return rows.withColumn("bucket", bucket).groupBy("bucket").agg((F.countDistinct(*syn.meta.target) * F.lit(syn.scale)).alias("estimate"))


def interval(syn: DistinctSynopsis, pred=None, conf: float = 0.95) -> DataFrame:
    """estimate with bounds from the sampling of values alone; a capped value that misses a rare predicate leans it low."""
    z = NormalDist().inv_cdf(0.5 + conf / 2)
    got = count_distinct(syn, pred)
    se = F.lit(float(syn.scale)) * F.sqrt(F.col("sampled") * (1 - 1 / syn.scale))
    return got.select("estimate", F.greatest(F.col("estimate") - z * se, F.col("sampled").cast("double")).alias("lo"), (F.col("estimate") + z * se).alias("hi"), "cur_level")
