"""Error, space and time measures."""

from __future__ import annotations

import math
import time

from pyspark.sql import Column, DataFrame, functions as F


def ratio_error(est: Column, exact: Column) -> Column:
    """The larger of both quotients; 1 if both are zero, infinite if one is."""
    return F.when((est == 0) & (exact == 0), F.lit(1.0)).when((est <= 0) | (exact <= 0), F.lit(float("inf"))).otherwise(F.greatest(est / exact, exact / est))


def duck_ratio(est: str, exact: str) -> str:
    return f"CASE WHEN {est} = 0 AND {exact} = 0 THEN 1.0 WHEN {est} <= 0 OR {exact} <= 0 THEN 'inf'::DOUBLE ELSE greatest({est}::DOUBLE / {exact}, {exact}::DOUBLE / {est}) END"


def pct_error(ratio: Column) -> Column:
    return (ratio - 1) * 100


def rel_error(est: Column, exact: Column) -> Column:
    return F.when(exact == 0, F.when(est == 0, F.lit(0.0))).otherwise(F.abs(est - exact) / F.abs(exact))


def trial_mean(df: DataFrame, *keys: str, measure: str = "ratio_error") -> DataFrame:
    """Mean over the seeds of each point."""
    return df.groupBy(*keys).agg(F.avg(measure).alias("mean_ratio"), F.count(F.lit(1)).alias("trials"))


def trial_quantiles(df: DataFrame, *keys: str, measure: str = "ratio_error") -> DataFrame:
    return df.groupBy(*keys).agg(F.expr(f"percentile({measure}, 0.95)").alias("p95_ratio"), F.max(measure).alias("worst_ratio"))


def coverage(df: DataFrame, eps: float, *keys: str) -> DataFrame:
    """Share of trials within the relative error eps."""
    return df.groupBy(*keys).agg(F.avg(F.when(rel_error(F.col("estimate"), F.col("exact")) <= eps, 1.0).otherwise(0.0)).alias("covered"))


def error_factor(worse: float, better: float) -> float:
    """How many times larger a percentage error is; infinite against none."""
    a, b = (worse - 1) * 100, (better - 1) * 100
    return math.inf if b == 0 and a > 0 else 1.0 if b == 0 else a / b


def field_mean(report: DataFrame, *keys: str) -> DataFrame:
    """Mean relative error over the fields of a report (field, estimate, exact)."""
    return report.groupBy(*keys).agg(F.avg(rel_error(F.col("estimate"), F.col("exact"))).alias("mean_rel_error"))


def survivors(df: DataFrame, bucket: str, threshold: int, value: str) -> DataFrame:
    """Share of rows, and of distinct values, that pass a level test."""
    per = df.groupBy(value).agg(F.max(F.when(F.col(bucket) < threshold, 1).otherwise(0)).alias("ok"), F.count(F.lit(1)).alias("n"))
    return per.agg(F.avg("ok").alias("values_share"), (F.sum(F.col("ok") * F.col("n")) / F.sum("n")).alias("rows_share"))


def timed(df: DataFrame) -> float:
    """Seconds to compute all rows."""
    began = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - began


def build_time(make) -> tuple[float, object]:
    """Seconds to extract and store all samples of an experiment, and what make() returned."""
    began = time.time()
    out = make()
    return time.time() - began, out


def maintenance_cost(make, n_rows: int) -> float:
    """Seconds for each inserted or deleted row of a batch."""
    return build_time(make)[0] / max(n_rows, 1)


def magnitude(slow: float, fast: float) -> float:
    """A speed-up in orders of magnitude."""
    return math.log10(max(slow, 1e-9) / max(fast, 1e-9))


def scans(df: DataFrame) -> int:
    """File scans in the executed plan."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return text.count("FileScan ")
