"""What the synopsis is compared with: exact answers, row samples and two estimators over them, sketches, histograms."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from ..functions.hashing import canonical

STEPS = 60  # halvings when the second estimator's equation is solved


def exact(df: DataFrame, target, pred=None) -> DataFrame:
    target = [target] if isinstance(target, str) else list(target)
    rows = df if pred is None else df.where(pred)
    return rows.agg(F.countDistinct(*target).alias("exact"))


def uniform_samples(df: DataFrame, sizes: list[int], seeds: list[int], row_key: list[str], n: int | None = None) -> tuple[DataFrame, int]:
    """Rows with seed and size: for each the rows of smallest priority. The predicate is not known here.

    A threshold on the priority keeps the sort to about the sample's size; it
    lies so far above the expected place that too few rows are out of reach.
    """
    n = df.count() if n is None else n
    most = min(max(sizes), n)
    bound = min(1.0, (most + 8 * most**0.5 + 60) / max(n, 1))
    text = canonical(df, row_key)
    rows = df.withColumn("seed", F.explode(F.array(*[F.lit(s) for s in seeds])))
    rows = rows.withColumn("_line", F.conv(F.substring(F.md5(F.concat(F.lit("sample"), F.col("seed").cast("string"), F.lit("|"), text)), 1, 15), 16, 10).cast("long"))
    rows = rows.where(F.col("_line") < F.lit(int(bound * (1 << 60)) if bound < 1 else 1 << 60))
    place = F.row_number().over(Window.partitionBy("seed").orderBy("_line", *row_key))
    rows = rows.withColumn("_place", place).where(F.col("_place") <= most)
    picked = F.array_compact(F.array(*[F.when(F.col("_place") <= b, F.lit(b)) for b in sizes]))
    return rows.withColumn("B", F.explode(picked)).drop("_line", "_place"), n


def uniform_sample(df: DataFrame, size: int, seed: int, row_key: list[str]) -> DataFrame:
    return uniform_samples(df, [size], [seed], row_key)[0].drop("seed", "B")


def prefix_sample(df: DataFrame, size: int, order: list[str]) -> DataFrame:
    """The first rows of the table: a part that says little about the whole."""
    return df.orderBy(*order).limit(size)


def freq_of_freq(sample: DataFrame, target, pred=None, keys: tuple[str, ...] = ()) -> DataFrame:
    """keys, j, f: how many values the sample holds exactly j times."""
    target = [target] if isinstance(target, str) else list(target)
    rows = sample if pred is None else sample.where(pred)
    for t in target:
        rows = rows.where(F.col(t).isNotNull())
    return rows.groupBy(*keys, *target).agg(F.count(F.lit(1)).alias("j")).groupBy(*keys, "j").agg(F.count(F.lit(1)).alias("f"))


def gee(d: Column, f1: Column, n: Column, r: Column) -> Column:
    """Singletons weigh the square root of the inverse sampling rate, all others one."""
    return F.sqrt(n / r) * f1 + (d - f1)


def ae_parts(f: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """d, r, f1, f2 and the two sums over frequencies from three on."""
    j, n = F.col("j").cast("double"), F.col("f").cast("double")
    tail = F.when(F.col("j") >= 3, F.exp(-j) * n).otherwise(0.0)
    return f.groupBy(*keys).agg(F.sum(n).alias("d"), F.sum(j * n).alias("r"), F.sum(F.when(F.col("j") == 1, n).otherwise(0.0)).alias("f1"), F.sum(F.when(F.col("j") == 2, n).otherwise(0.0)).alias("f2"), F.sum(tail).alias("s0"), F.sum(tail * j).alias("s1"))


def ae(d: Column, f1: Column, f2: Column, s0: Column, s1: Column, unseen: Column) -> Column:
    """Struct of estimate and clamped: the second estimator, its equation solved by halving.

    Without a root below d + unseen rows (as when all values are singletons)
    the answer is held there and marked.
    """
    c = f1 + 2 * f2
    gap = lambda m: m - f1 - f2 - f1 * (s0 + m * F.exp(-c / m)) / (s1 + c * F.exp(-c / m))
    lo, hi = f1 + f2, f1 + f2 + unseen
    step = lambda acc, _: F.when(gap((acc["lo"] + acc["hi"]) / 2) < 0, F.struct(((acc["lo"] + acc["hi"]) / 2).alias("lo"), acc["hi"].alias("hi"))).otherwise(F.struct(acc["lo"].alias("lo"), ((acc["lo"] + acc["hi"]) / 2).alias("hi")))
    found = F.aggregate(F.sequence(F.lit(1), F.lit(STEPS)), F.struct(lo.alias("lo"), hi.alias("hi")), step)
    none = f1 == 0
    over = ~none & (gap(hi) < 0)
    m = (found["lo"] + found["hi"]) / 2
    return F.when(none, F.struct(d.alias("estimate"), F.lit(False).alias("clamped"))).when(over, F.struct((d + unseen).alias("estimate"), F.lit(True).alias("clamped"))).otherwise(F.struct((d + m - f1 - f2).alias("estimate"), F.lit(False).alias("clamped")))


def estimators(sample: DataFrame, n: int, target, pred=None, keys: tuple[str, ...] = ("seed", "B")) -> DataFrame:
    """keys, n, r, d, f1, f2, gee, ae, ae_clamped. A predicate acts on the sample; the rows it covers are scaled up."""
    sizes = sample.groupBy(*keys).agg(F.count(F.lit(1)).cast("double").alias("r_all"))
    parts = ae_parts(freq_of_freq(sample, target, pred, keys), keys)
    got = sizes.join(parts, list(keys), "left").fillna(0.0, ["d", "r", "f1", "f2", "s0", "s1"]) if keys else sizes.crossJoin(parts)
    c = F.col
    total = F.lit(float(n)) * c("r") / c("r_all")
    out = got.withColumn("_ae", ae(c("d"), c("f1"), c("f2"), c("s0"), c("s1"), F.greatest(total - c("r"), F.lit(0.0))))
    return out.select(*keys, F.lit(n).alias("n"), c("r").cast("long").alias("r"), c("d").cast("long").alias("d"), c("f1").cast("long").alias("f1"), c("f2").cast("long").alias("f2"), gee(c("d"), c("f1"), F.lit(float(n)), c("r_all")).alias("gee"), c("_ae.estimate").alias("ae"), c("_ae.clamped").alias("ae_clamped"))


def naive(sample: DataFrame, n: int, target, pred=None, keys: tuple[str, ...] = ("seed", "B")) -> DataFrame:
    """Distinct values of the sample as they are, and times the inverse sampling rate."""
    target = [target] if isinstance(target, str) else list(target)
    seen = F.countDistinct(*[F.when(pred if pred is not None else F.lit(True), F.col(t)) for t in target])
    got = sample.groupBy(*keys).agg(seen.alias("as_is"), F.count(F.lit(1)).alias("r"))
    return got.select(*keys, "as_is", (F.col("as_is") * F.lit(float(n)) / F.col("r")).alias("scaled"))


def sketches(df: DataFrame, target: str) -> DataFrame:
    """Built-in sketches: small, but no later predicate can be asked."""
    return df.agg(F.approx_count_distinct(target, 0.02).alias("hll_plus"), F.hll_sketch_estimate(F.hll_sketch_agg(F.col(target).cast("string"), 12)).alias("hll_sketch"))


def histogram_ndv(df: DataFrame, target: str, column: str, buckets: int, lo: float, hi: float, pred_lo: float, pred_hi: float) -> DataFrame:
    """Equal-width counts of rows and values; a range takes its share of each bucket it touches."""
    width = (hi - lo) / buckets
    b = F.least(F.floor((F.col(column) - lo) / width), F.lit(buckets - 1)).alias("b")
    per = df.where(F.col(column).between(lo, hi)).groupBy(b).agg(F.countDistinct(target).alias("ndv"))
    left, right = F.lit(lo) + F.col("b") * width, F.lit(lo) + (F.col("b") + 1) * width
    share = F.greatest(F.least(right, F.lit(pred_hi)) - F.greatest(left, F.lit(pred_lo)), F.lit(0.0)) / width
    return per.agg(F.sum(F.col("ndv") * share).alias("estimate"))
