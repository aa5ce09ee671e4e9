"""The experiments over the given tables: all methods at the same sizes, several seeds, one plan."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from ..functions import metrics
from ..functions.hashing import LevelHash, canonical
from ..operators import baselines, zipf
from ..sources.tables import table

SEEDS = (1, 2, 3, 4, 5, 6, 7)


@dataclass(frozen=True)
class Size:
    """A budget as a share of the rows or a number of rows; cap None: the rule of thumb, cap_max at most."""

    share: float | None = None
    rows: int | None = None
    cap: int | None = None
    cap_max: int = 100

    def budget(self, n: int) -> int:
        return int(self.share * n) if self.rows is None else min(self.rows, n)

    def t(self, n: int) -> int:
        return self.cap if self.cap is not None else max(1, min(self.cap_max, self.budget(n) // 50))


@dataclass(frozen=True)
class Workload:
    name: str
    source: Callable[[SparkSession, str], DataFrame]
    duck: str  # the same rows in DuckDB
    target: str
    row_key: tuple[str, ...]
    preds: dict[str, str] = field(default_factory=lambda: {"all": "true"})
    sizes: tuple[Size, ...] = (Size(share=0.05),)
    kind: str = "md5_60"
    bits: int = 31
    charge: bool = True
    derived: bool = False  # the source is computed: it is held on the executors' disks while a comparison reads it several times


def of(name: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf: table(spark, sf, name)


LINE_KEY = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")


def words(spark: SparkSession, sf: str) -> DataFrame:
    """A row for each word of the English documents: document, place, word."""
    docs = table(spark, sf, "documents").where("lang = 'en'")
    return docs.select("doc_id", F.posexplode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), 0)).alias("pos", "word"))


DUCK_WORDS = "SELECT doc_id, generate_subscripts(w, 1) - 1 AS pos, unnest(w) AS word FROM (SELECT doc_id, regexp_extract_all(lower(text), '[a-z]+') AS w FROM documents WHERE lang = 'en')"


def zipf_source(z: float, domain: int):
    return lambda spark, sf: zipf.with_zipf(table(spark, sf, "lineitem"), list(LINE_KEY), z, domain)


def duck_zipf(z: float, domain: int, rows: str = "lineitem", key: tuple[str, ...] = LINE_KEY) -> str:
    from ..functions.hashing import duck_canonical

    top = zipf.thresholds(z, domain)
    u = f"(CAST('0x' || substr(md5('zipf|' || {duck_canonical(list(key))}), 1, 15) AS BIGINT) % {zipf.SCALE})"
    return f"SELECT *, CAST(len(list_filter({top}, lambda x: x <= {u})) AS BIGINT) AS v FROM {rows}"


def ranged(n: int, z: float, domain: int):
    return lambda spark, sf: zipf.with_zipf(spark.range(n), ["id"], z, domain)


def repeated(k: int):
    """orders k times over: a table of k times its rows, copy by copy, with a rank drawn for each row."""
    return lambda spark, sf: zipf.with_zipf(table(spark, sf, "orders").select("o_orderkey", F.explode(F.sequence(F.lit(1), F.lit(k))).alias("copy")), ["o_orderkey", "copy"], 1.0, 200)


def duck_repeated(k: int) -> str:
    return duck_zipf(1.0, 200, f"(SELECT o_orderkey, copy FROM orders, range(1, {k + 1}) r(copy))", ("o_orderkey", "copy"))


def per_seed(df: DataFrame, w: Workload, seeds) -> DataFrame:
    """df with seed and the target's bucket under it."""
    if w.kind == "linear":
        hs = [LevelHash.linear(w.bits, s) for s in seeds]
        cfg = F.array(*[F.struct(F.lit(h.seed).alias("seed"), F.lit(h.alpha).cast("long").alias("a"), F.lit(h.beta).cast("long").alias("b")) for h in hs])
        out = df.withColumn("_h", F.explode(cfg))
        return out.withColumns({"seed": F.col("_h.seed"), "_bucket": (F.col(w.target).cast("long") * F.col("_h.a") + F.col("_h.b")).bitwiseAND(F.lit(2**w.bits - 1))}).drop("_h")
    out = df.withColumn("seed", F.explode(F.array(*[F.lit(s) for s in seeds])))
    text = F.concat(F.col("seed").cast("string"), F.lit("|"), canonical(df, [w.target]))
    if w.kind == "xx64":
        return out.withColumn("_bucket", F.shiftrightunsigned(F.xxhash64(text), 4))
    return out.withColumn("_bucket", F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long"))


def levels(df: DataFrame, w: Workload, seeds, n: int) -> DataFrame:
    """seed, B, t and the level: a synopsis for every seed and size out of one count by value."""
    bits = w.bits if w.kind == "linear" else 60
    per = df.where(F.col(w.target).isNotNull()).groupBy(w.target).agg(F.count(F.lit(1)).alias("n_rows"))
    per = per_seed(per, w, seeds).withColumn("_lvl", LevelHash(w.kind, 0, bits).level(F.col("_bucket")))
    sizes = sorted({(s.budget(n), s.t(n)) for s in w.sizes})  # sizes may meet at the number of rows
    grid = F.explode(F.array(*[F.struct(F.lit(b).cast("long").alias("B"), F.lit(t).alias("t")) for b, t in sizes]))
    cost = per.select("seed", "_lvl", "n_rows", grid.alias("s")).select("seed", "_lvl", "n_rows", "s.B", "s.t")
    size = F.least("n_rows", "t") + (F.when(F.col("n_rows") >= F.col("t"), 1).otherwise(0) if w.charge else F.lit(0))
    cost = cost.groupBy("seed", "B", "t", "_lvl").agg(F.sum(size).alias("c"))
    above = F.sum("c").over(Window.partitionBy("seed", "B", "t").orderBy(F.desc("_lvl")))
    return cost.withColumn("above", above).groupBy("seed", "B", "t").agg(F.coalesce(F.max(F.when(F.col("above") >= F.col("B"), F.col("_lvl") + 1)), F.lit(0)).alias("cur_level"))


HOT = 10_000  # values that hold over 1 / HOT of all rows are hot: HOT of them at most


def lines_up(df: DataFrame, w: Workload, most: int, n: int) -> DataFrame:
    """_hot_value and _bound for the hot values: more than ``most`` rows of each should have a priority below the bound."""
    line = most + 8 * most**0.5 + 60
    hot = df.groupBy(F.col(w.target).alias("_hot_value")).agg(F.count(F.lit(1)).alias("_n")).where(F.col("_n") > max(n // HOT, int(4 * line)))
    return hot.select("_hot_value", F.lower(F.lpad(F.hex((F.lit(line * (1 << 60)) / F.col("_n")).cast("long")), 15, "0")).alias("_bound"))


def kept_rows(df: DataFrame, w: Workload, seeds=SEEDS, n: int | None = None) -> DataFrame:
    """The rows that the synopsis of every seed and size keeps, with seed, B, t and cur_level."""
    n = df.count() if n is None else n
    bits = w.bits if w.kind == "linear" else 60
    cur = levels(df, w, seeds, n)
    rows = per_seed(df.where(F.col(w.target).isNotNull()), w, seeds).join(F.broadcast(cur), "seed").where(F.col("_bucket") < F.expr(f"shiftleft(1L, {bits} - cur_level)"))
    pri = F.md5(F.concat(F.lit("row"), F.col("seed").cast("string"), F.lit("|"), canonical(df, list(w.row_key))))
    slot = F.row_number().over(Window.partitionBy("seed", "B", "t", w.target).orderBy("_pri", *w.row_key))
    most = max(s.t(n) for s in w.sizes)  # a number in the plan: every task drops a value's surplus before the shuffle
    rows = rows.withColumn("_pri", pri)
    # A bound holds only where ``most`` rows are counted below it (repeated row keys share a priority): nothing is lost.
    below = rows.join(F.broadcast(lines_up(df, w, most, n)), F.col(w.target) == F.col("_hot_value")).where(F.col("_pri") < F.col("_bound"))
    below = below.groupBy(F.col("seed").alias("_s"), F.col("B").alias("_B"), F.col("t").alias("_t"), "_hot_value", "_bound").agg(F.count(F.lit(1)).alias("_below")).where(F.col("_below") >= most)
    same = (F.col(w.target) == F.col("_hot_value")) & (F.col("seed") == F.col("_s")) & (F.col("B") == F.col("_B")) & (F.col("t") == F.col("_t"))
    rows = rows.join(F.broadcast(below), same, "left").where(F.col("_bound").isNull() | (F.col("_pri") < F.col("_bound")))
    rows = rows.drop("_s", "_B", "_t", "_hot_value", "_bound", "_below")
    return rows.withColumn("_slot", slot).where(F.col("_slot") <= most).where(F.col("_slot") <= F.col("t"))


def synopsis_estimates(df: DataFrame, w: Workload, seeds=SEEDS, n: int | None = None) -> DataFrame:
    """pred, seed, B, t, cur_level, kept_rows, estimate."""
    kept = kept_rows(df, w, seeds, n)
    names = list(w.preds)
    aggs = [F.countDistinct(F.when(F.expr(p), F.col(w.target))).alias(f"p{i}") for i, p in enumerate(w.preds.values())]
    got = kept.groupBy("seed", "B", "t", "cur_level").agg(F.count(F.lit(1)).alias("kept_rows"), *aggs)
    each = F.explode(F.array(*[F.struct(F.lit(p).alias("pred"), F.col(f"p{i}").alias("k")) for i, p in enumerate(names)]))
    out = got.select("seed", "B", "t", "cur_level", "kept_rows", each.alias("e")).select("e.pred", "seed", "B", "t", "cur_level", "kept_rows", (F.col("e.k") * F.expr("shiftleft(1L, cur_level)")).cast("double").alias("estimate"))
    return out


def sample_estimates(df: DataFrame, w: Workload, seeds=SEEDS, n: int | None = None) -> DataFrame:
    """pred, seed, B, method, estimate from uniform row samples of the same sizes."""
    n = df.count() if n is None else n
    sample, n = baselines.uniform_samples(df, sorted({s.budget(n) for s in w.sizes}), list(seeds), list(w.row_key), n)
    out = None
    for name, pred in w.preds.items():
        got = baselines.estimators(sample, n, w.target, F.expr(pred)).withColumn("pred", F.lit(name))
        both = got.select("pred", "seed", F.col("B").cast("long").alias("B"), F.expr("stack(2, 'gee', gee, 'ae', ae) as (method, estimate)"))
        out = both if out is None else out.unionByName(both)
    return out


def exact(df: DataFrame, w: Workload) -> DataFrame:
    got = df.agg(*[F.countDistinct(F.when(F.expr(p), F.col(w.target))).alias(f"p{i}") for i, p in enumerate(w.preds.values())])
    each = F.explode(F.array(*[F.struct(F.lit(p).alias("pred"), F.col(f"p{i}").alias("exact")) for i, p in enumerate(w.preds)]))
    return got.select(each.alias("e")).select("e.*")


def compare(spark: SparkSession, sf_dir: str, w: Workload, seeds=SEEDS) -> DataFrame:
    """method, pred, B, seed, estimate, exact, ratio_error."""
    df = w.source(spark, sf_dir).persist(StorageLevel.DISK_ONLY) if w.derived else w.source(spark, sf_dir)
    n = df.count()
    syn = synopsis_estimates(df, w, seeds, n).select("pred", "seed", "B", F.lit("synopsis").alias("method"), "estimate")
    both = syn.unionByName(sample_estimates(df, w, seeds, n)).join(F.broadcast(exact(df, w)), "pred")
    ratio = metrics.ratio_error(F.col("estimate"), F.col("exact").cast("double"))
    return both.select("method", "pred", "B", "seed", F.round("estimate", 4).alias("estimate"), F.col("exact").cast("long").alias("exact"), F.round(ratio, 4).alias("ratio_error"))


def summary(spark: SparkSession, sf_dir: str, w: Workload, seeds=SEEDS) -> DataFrame:
    """Mean, 95th percentile and worst ratio error over the seeds."""
    got = compare(spark, sf_dir, w, seeds)
    return got.groupBy("method", "pred", "B").agg(F.round(F.avg("ratio_error"), 3).alias("mean_ratio"), F.round(F.expr("percentile(ratio_error, 0.95)"), 3).alias("p95_ratio"), F.round(F.max("ratio_error"), 3).alias("worst_ratio"))


def thirds(*rows: int, cap: int = 50) -> tuple[Size, ...]:
    return tuple(Size(rows=r, cap=cap) for r in rows)


W1 = Workload("w1", of("orders"), "SELECT * FROM orders", "o_custkey", ("o_orderkey",), {"since": "o_orderdate >= CAST('2001-01-01' AS DATE)"}, (Size(share=0.05), Size(share=0.2)))
W2 = {z: Workload(f"w2_z{z:g}", zipf_source(z, 500), duck_zipf(z, 500), "v", LINE_KEY, sizes=(Size(share=0.01, cap=100),)) for z in (0.0, 0.5, 1.0, 1.5, 2.0, 2.5, 3.0, 3.5, 4.0)}
W3 = Workload("w3", of("lineitem"), "SELECT * FROM lineitem", "l_partkey", LINE_KEY, {f"q{k}": f"l_quantity <= {k}" for k in (1, 5, 10, 25, 50)}, (Size(share=0.01), Size(share=0.05, cap=100)))
#: 10,000, 20,000 and 40,000 name tables in the proportion 1 : 2 : 4: orders once, twice and four times.
W4 = {n: Workload(f"w4_{n}", repeated(n // 10_000), duck_repeated(n // 10_000), "v", ("o_orderkey", "copy"), sizes=(Size(share=0.02, cap=10),)) for n in (10_000, 20_000, 40_000)}
W5 = Workload("w5", of("lineitem"), "SELECT * FROM lineitem", "l_orderkey", LINE_KEY, sizes=tuple(Size(share=s, cap_max=25) for s in (0.002, 0.004, 0.008, 0.016, 0.032, 0.064)))
W6 = {k: Workload(f"w6_k{k}", of("lineitem"), "SELECT * FROM lineitem", "l_partkey", LINE_KEY, {"some": "l_quantity <= 25"}, (Size(share=0.064 / k),)) for k in (1, 2, 4, 8, 16, 32)}
W7 = Workload("w7", words, DUCK_WORDS, "word", ("doc_id", "pos"), sizes=thirds(500, 1000, 2000, 4000, 8000, 20_000), derived=True)
W8 = Workload("w8", of("lineitem"), "SELECT * FROM lineitem", "l_partkey", LINE_KEY, {"above": "l_partkey >= 820 AND l_returnflag <> 'R'"}, thirds(1000, 2000, 4000, 8000, 16_000, 32_000))
W9A = Workload("w9a", of("customer"), "SELECT * FROM customer", "c_nationkey", ("c_custkey",), {"any": "(c_mktsegment = 'BUILDING' OR c_mktsegment = 'MACHINERY' OR c_mktsegment = 'FURNITURE') AND c_acctbal < 1500"}, (Size(share=0.1, cap=25), Size(share=0.4, cap=50)))
W9B = Workload("w9b", of("documents"), "SELECT * FROM documents", "source", ("doc_id",), {"any": "lang = 'de' OR lang = 'es' OR lang = 'fr'"}, (Size(share=0.2, cap=10), Size(share=0.5, cap=25)))
W16 = Workload("w16", of("pages"), "SELECT * FROM pages", "url", ("page_id",), sizes=(Size(share=0.2),))
A1 = {t: Workload(f"a1_t{t}", of("lineitem"), "SELECT * FROM lineitem", "l_partkey", LINE_KEY, {"q5": "l_quantity <= 5"}, (Size(share=0.05, cap=t),)) for t in (1, 20, 50, 100, 100_000)}
A2 = {k: Workload(f"a2_{k}", of("orders"), "SELECT * FROM orders", "o_custkey", ("o_orderkey",), W1.preds, (Size(share=0.05),), kind=k, bits=17) for k in ("linear", "md5_60")}
A2X = Workload("a2_xx64", of("orders"), "", "o_custkey", ("o_orderkey",), W1.preds, (Size(share=0.05),), kind="xx64")
A2Z = {k: Workload(f"a2_skew_{k}", zipf_source(0.0, 500), duck_zipf(0.0, 500), "v", LINE_KEY, sizes=(Size(share=0.01, cap=100),), kind=k, bits=9) for k in ("linear", "md5_60")}
A1B = {t: Workload(f"a1_above_t{t}", of("lineitem"), "SELECT * FROM lineitem", "l_partkey", LINE_KEY, W8.preds, (Size(share=0.05, cap=t),)) for t in (1, 5, 50, 1000)}  # 5: the rule of thumb for 0.4 of the rows, 2 / q
W2_FULL = {z: Workload(f"w2_full_z{z:g}", ranged(1_000_000, z, 50_000), "", "v", ("id",), sizes=(Size(rows=10_000, cap=100),), derived=True) for z in (0.0, 1.0, 2.0, 3.0)}
W4_FULL = {n: Workload(f"w4_full_{n}", ranged(n, 1.0, 50_000), "", "v", ("id",), sizes=(Size(share=0.01, cap=100),), derived=True) for n in (100_000, 250_000, 500_000, 1_000_000)}
A3 = Workload("a3", of("orders"), "SELECT * FROM orders", "o_custkey", ("o_orderkey",), W1.preds, (Size(share=0.05, cap=5),), charge=False)

ALL: dict[str, Workload] = {w.name: w for w in [W1, *W2.values(), W3, *W4.values(), W5, *W6.values(), W7, W8, W9A, W9B, W16, *A1.values(), *A1B.values(), *A2.values(), *A2Z.values(), A3]}
#: Without SQL: DuckDB has no xxhash64, and its list of thresholds is too slow over a million rows of 50,000 ranks.
UNCHECKED: dict[str, Workload] = {w.name: w for w in [A2X, *W2_FULL.values(), *W4_FULL.values()]}
