"""Columns with a Zipf distribution, the same for every run."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, functions as F

from ..functions.hashing import canonical

SCALE, BINS = 1 << 31, 4096


def thresholds(z: float, domain: int) -> list[int]:
    """Upper bounds, in parts of 2^31, of the ranks 0 to domain - 1."""
    weight = np.arange(1, domain + 1, dtype=float) ** -z
    top = np.floor(np.cumsum(weight) / weight.sum() * SCALE).astype(np.int64)
    top[-1] = SCALE
    return top.tolist()


def with_zipf(df: DataFrame, row_key: list[str], z: float, domain: int, name: str = "v") -> DataFrame:
    """df with a rank drawn by the row's key: an equi-join on coarse bins, then a range."""
    top = thresholds(z, domain)
    low = [0, *top[:-1]]
    size = SCALE // BINS
    table = df.sparkSession.createDataFrame([(r, a, b) for r, (a, b) in enumerate(zip(low, top)) if b > a], "rank long, lo long, hi long")
    table = table.withColumn("bin", F.explode(F.sequence((F.col("lo") / size).cast("long"), ((F.col("hi") - 1) / size).cast("long"))))
    u = F.conv(F.substring(F.md5(F.concat(F.lit("zipf|"), canonical(df, row_key))), 1, 15), 16, 10).cast("long") % SCALE
    drawn = df.withColumn("_u", u).withColumn("_bin", (F.col("_u") / size).cast("long"))
    joined = drawn.join(F.broadcast(table), (F.col("_bin") == F.col("bin")) & (F.col("_u") >= F.col("lo")) & (F.col("_u") < F.col("hi")))
    return joined.withColumn(name, F.col("rank")).drop("_u", "_bin", "rank", "lo", "hi", "bin")
