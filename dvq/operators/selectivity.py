"""The selectivities that size a synopsis."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F


def _c(pred):
    return F.expr(pred) if isinstance(pred, str) else pred


def target(df: DataFrame, column: str, pred) -> DataFrame:
    """Share of all distinct values with a row under the predicate."""
    return df.agg((F.countDistinct(F.when(_c(pred), F.col(column))) / F.countDistinct(column)).alias("target_selectivity"))


def value(df: DataFrame, column: str, pred) -> DataFrame:
    """For each value with such a row, the share of its rows under the predicate."""
    return df.where(F.col(column).isNotNull()).groupBy(column).agg(F.avg(F.when(_c(pred), 1.0).otherwise(0.0)).alias("value_selectivity")).where("value_selectivity > 0")


def value_median(df: DataFrame, column: str, pred, fraction: float = 0.5, approximate: bool = False) -> DataFrame:
    """The median (or another fraction) over the values; exact, or by a sketch where values are many."""
    f = "approx_percentile" if approximate else "percentile"
    return value(df, column, pred).agg(F.expr(f"{f}(value_selectivity, {fraction})").alias("value_selectivity"))


def rows(df: DataFrame, pred) -> DataFrame:
    return df.agg(F.avg(F.when(_c(pred), 1.0).otherwise(0.0)).alias("row_selectivity"))
