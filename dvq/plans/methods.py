"""Registered queries of single methods, and their SQL in DuckDB."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..functions import params
from ..functions.hashing import LevelHash
from ..operators import baselines, build, estimate, joins, maintain, merge, reports, selectivity, synopsis
from ..sources.tables import table
from . import oracles
from .catalog import Catalog
from .rewrite import DistinctQuery, answer
from .workloads import DUCK_WORDS, LINE_KEY, W1, W3, Size, Workload, of, words

ORDERS, LINES = "SELECT * FROM orders", "SELECT * FROM lineitem"
SINCE = W1.preds["since"]
LINEAR, MD5 = LevelHash.linear(17, 3), LevelHash.md5_60(1)
B, T = 3000, 60  # of 15,000 orders at the comparing scale
LB, LT = 3000, 50

QUERIES: dict = {}
SQL: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


def orders_syn(spark, sf, h=MD5, budget=B, cap=T, **more):
    return build.two_phase(table(spark, sf, "orders"), "o_custkey", budget, cap, h, ["o_orderkey"], **more)


def lines_syn(spark, sf, h=MD5, target="l_partkey", budget=LB, cap=LT, **more):
    return build.two_phase(table(spark, sf, "lineitem"), target, budget, cap, h, list(LINE_KEY), **more)


def duck_orders(h=MD5, budget=B, cap=T, charge=True, src=ORDERS):
    return oracles.build(src, ["o_custkey"], ["o_orderkey"], str(budget), cap, h, charge)


def duck_lines(h=MD5, target="l_partkey", budget=LB, cap=LT, src=LINES):
    return oracles.build(src, [target] if isinstance(target, str) else target, list(LINE_KEY), str(budget), cap, h)


META = "SELECT cur_level, (SELECT coalesce(sum(n_kept), 0)::BIGINT FROM counts) AS kept_rows, (SELECT count(*) FROM counts) AS kept_values, (SELECT coalesce(sum(n_kept + CASE WHEN n_rows >= {cap} THEN 1 ELSE 0 END), 0)::BIGINT FROM counts) AS charged FROM cur"

for _name, _h in (("linear", LINEAR), ("md5", MD5)):

    @register(f"syn_levels_orders_{_name}", f"WITH {duck_orders(_h)} SELECT lvl, count(*) AS n_values, sum(least(n_rows, {T}) + CASE WHEN n_rows >= {T} THEN 1 ELSE 0 END)::BIGINT AS cost FROM by_value GROUP BY lvl")
    def _levels(spark, sf, h=_h):
        per = build.value_counts(table(spark, sf, "orders"), ["o_custkey"], h)
        return per.groupBy(F.col("_lvl").alias("lvl")).agg(F.count(F.lit(1)).alias("n_values"), F.sum(synopsis.cost_of(F.col("n_rows"), T, True)).alias("cost"))

    @register(f"syn_meta_orders_{_name}", f"WITH {duck_orders(_h)} {META.format(cap=T)}")
    def _meta(spark, sf, h=_h):
        return orders_syn(spark, sf, h).space()

    @register(f"est_w1_{_name}", f"WITH {duck_orders(_h)} SELECT count(DISTINCT o_custkey) * (1::BIGINT << any_value(cur_level)) AS estimate, any_value(cur_level) AS cur_level, count(DISTINCT o_custkey) AS sampled, (SELECT count(DISTINCT o_custkey) FROM src WHERE {SINCE}) AS exact FROM kept, cur WHERE {SINCE}")
    def _est(spark, sf, h=_h):
        exact = table(spark, sf, "orders").where(SINCE).agg(F.countDistinct("o_custkey").alias("exact"))
        return estimate.count_distinct(orders_syn(spark, sf, h), SINCE).drop("exact_by_level").crossJoin(F.broadcast(exact))


QUERIES["est_w1"], SQL["est_w1"] = QUERIES["est_w1_md5"], SQL["est_w1_md5"]


@register("syn_counts_orders", f"WITH {duck_orders()} SELECT o_custkey, lvl, n_rows, n_kept::INT AS n_kept FROM counts")
def _counts(spark, sf):
    return orders_syn(spark, sf).counts.select("o_custkey", F.col("_lvl").alias("lvl"), "n_rows", "n_kept")


ROWS_SQL = f"SELECT {', '.join(LINE_KEY)}, slot::INT AS slot FROM kept"


@register("syn_rows_lineitem_partkey", f"WITH {duck_lines()} {ROWS_SQL}")
def _rows(spark, sf):
    return lines_syn(spark, sf).rows.select(*LINE_KEY, F.col("_slot").alias("slot"))


@register("syn_one_scan_lineitem", f"WITH {duck_lines()} {ROWS_SQL}")
def _one_scan(spark, sf):
    got = build.one_scan(table(spark, sf, "lineitem"), "l_partkey", LB, LT, MD5, list(LINE_KEY), fan_in=4, tasks=16)
    return got.rows.select(*LINE_KEY, F.col("_slot").alias("slot"))


@register("syn_merge_lineitem", f"WITH {duck_lines()} {ROWS_SQL}")
def _merge(spark, sf):
    t = table(spark, sf, "lineitem")
    halves = [build.two_phase(t.where(f"l_orderkey % 2 = {k}"), "l_partkey", LB, LT, MD5, list(LINE_KEY)) for k in (0, 1)]
    return merge.merge(*halves).rows.select(*LINE_KEY, F.col("_slot").alias("slot"))


@register("syn_shrink_orders", f"WITH {duck_orders(budget=B // 2)} {META.format(cap=T)}")
def _shrink(spark, sf):
    return synopsis.shrink(orders_syn(spark, sf), B // 2).space()


@register("syn_floor_lineitem_orderkey", f"WITH {duck_lines(target='l_orderkey', budget=1000, cap=25)} {META.format(cap=25)}")
def _floored(spark, sf):
    t = table(spark, sf, "lineitem")
    return build.two_phase(t, "l_orderkey", 1000, 25, MD5, list(LINE_KEY), floor=build.safe_floor(t, "l_orderkey", 1000)).space()


@register("syn_cap_one", f"WITH {duck_orders(cap=1)} SELECT (SELECT count(*) FROM counts) * (1::BIGINT << cur_level) AS estimate, cur_level FROM cur")
def _cap_one(spark, sf):
    return estimate.count_distinct(orders_syn(spark, sf, cap=1)).select("estimate", "cur_level")


@register("syn_uncharged", f"WITH {duck_orders(cap=5, charge=False)} SELECT cur_level, (SELECT count(*) FROM counts) AS kept_values FROM cur")
def _uncharged(spark, sf):
    return orders_syn(spark, sf, cap=5, charge_counts=False).space().select("cur_level", "kept_values")


@register("est_total_orders", f"WITH {duck_orders()} SELECT (SELECT count(*) FROM counts) * (1::BIGINT << cur_level) AS estimate, cur_level FROM cur")
def _total(spark, sf):
    return estimate.count_distinct(orders_syn(spark, sf)).select("estimate", "cur_level")


@register("est_target_range_orders", f"WITH {duck_orders()} SELECT (SELECT count(*) FROM counts WHERE o_custkey BETWEEN 100 AND 900) * (1::BIGINT << cur_level) AS estimate, cur_level FROM cur")
def _range(spark, sf):
    return estimate.count_distinct(orders_syn(spark, sf), "o_custkey BETWEEN 100 AND 900", on_target=True).select("estimate", "cur_level")


@register("est_exact_level_zero", "SELECT count(DISTINCT c_nationkey) AS estimate, 0 AS cur_level, true AS exact_by_level FROM customer")
def _zero(spark, sf):
    got = build.two_phase(table(spark, sf, "customer"), "c_nationkey", 10_000, 50, MD5, ["c_custkey"])
    return estimate.count_distinct(got).select("estimate", "cur_level", "exact_by_level")


@register("est_by_year_orders", f"WITH {duck_orders()} SELECT year(o_orderdate)::INT AS y, count(DISTINCT o_custkey) * (1::BIGINT << any_value(cur_level)) AS estimate FROM kept, cur GROUP BY 1")
def _by_year(spark, sf):
    return estimate.count_distinct_by(orders_syn(spark, sf), [F.year("o_orderdate").alias("y")])


@register("est_hist_partkey", f"WITH {duck_lines()} SELECT least(l_partkey // 100, 19)::INT AS bucket, count(*) * (1::BIGINT << any_value(cur_level)) AS estimate FROM counts, cur WHERE l_partkey BETWEEN 0 AND 2000 GROUP BY 1")
def _hist(spark, sf):
    return estimate.ndv_histogram(lines_syn(spark, sf), "l_partkey", list(range(0, 2001, 100)))


@register("est_interval_w1", f"WITH {duck_orders()}, k AS (SELECT count(DISTINCT o_custkey) AS k FROM kept WHERE {SINCE}) SELECT k * (1::BIGINT << cur_level) AS estimate, round(greatest(k * (1::BIGINT << cur_level) - 1.959963984540054 * (1::BIGINT << cur_level) * sqrt(k * (1 - 1.0 / (1::BIGINT << cur_level))), k), 4) AS lo, round(k * (1::BIGINT << cur_level) + 1.959963984540054 * (1::BIGINT << cur_level) * sqrt(k * (1 - 1.0 / (1::BIGINT << cur_level))), 4) AS hi, cur_level FROM k, cur")
def _interval(spark, sf):
    got = estimate.interval(orders_syn(spark, sf), SINCE)
    return got.withColumns({"lo": F.round("lo", 4), "hi": F.round("hi", 4)})


@register("sel_target", f"SELECT round(count(DISTINCT CASE WHEN {SINCE} THEN o_custkey END)::DOUBLE / count(DISTINCT o_custkey), 6) AS target_selectivity FROM orders")
def _sel_t(spark, sf):
    return selectivity.target(table(spark, sf, "orders"), "o_custkey", SINCE).select(F.round("target_selectivity", 6).alias("target_selectivity"))


_VALUE = f"SELECT o_custkey, avg(CASE WHEN {SINCE} THEN 1.0 ELSE 0.0 END) AS s FROM orders GROUP BY o_custkey HAVING s > 0"


@register("sel_value", f"SELECT o_custkey, round(s, 6) AS value_selectivity FROM ({_VALUE})")
def _sel_v(spark, sf):
    return selectivity.value(table(spark, sf, "orders"), "o_custkey", SINCE).withColumn("value_selectivity", F.round("value_selectivity", 6))


@register("sel_value_median", f"SELECT round(quantile_cont(s, 0.5), 6) AS value_selectivity FROM ({_VALUE})")
def _sel_m(spark, sf):
    return selectivity.value_median(table(spark, sf, "orders"), "o_custkey", SINCE).select(F.round("value_selectivity", 6).alias("value_selectivity"))


@register("sel_rows", f"SELECT round(avg(CASE WHEN {SINCE} THEN 1.0 ELSE 0.0 END), 6) AS row_selectivity FROM orders")
def _sel_r(spark, sf):
    return selectivity.rows(table(spark, sf, "orders"), SINCE).select(F.round("row_selectivity", 6).alias("row_selectivity"))


_CAP_SHARES = tuple(s.share for s in W3.sizes)
_CAP_SQL = " UNION ALL ".join(f"SELECT '{p}' AS pred, count(*) FILTER (WHERE {e})::DOUBLE / count(*) AS q, floor({s!r}::DOUBLE * count(*))::INT AS B FROM lineitem" for p, e in W3.preds.items() for s in _CAP_SHARES)


@register("params_cap", f"SELECT pred, q, B, greatest(1, least(floor(2 / q), B // 50))::INT AS t FROM ({_CAP_SQL}) WHERE q > 0")
def _cap(spark, sf):
    """The cap for each of W3's predicates, by its share of lineitem's rows, and each of W3's sizes."""
    got = table(spark, sf, "lineitem").agg(F.count(F.lit(1)).alias("n"), *[F.count_if(F.expr(e)).alias(p) for p, e in W3.preds.items()]).first()
    grid = [(p, got[p] / got["n"], int(s * got["n"])) for p in W3.preds for s in _CAP_SHARES if got[p]]
    return spark.createDataFrame([(p, q, b, params.cap_for(q, b)) for p, q, b in grid], "pred string, q double, B int, t int")


@register("params_cap_sessions", "SELECT max(n) + 1 AS t FROM (SELECT count(*) AS n FROM lineitem GROUP BY l_orderkey)")
def _cap_s(spark, sf):
    return spark.createDataFrame([(params.cap_for_sessions(table(spark, sf, "lineitem"), "l_orderkey"),)], "t long")


@register("params_guarantee", "SELECT eps, ceil(ln(1 / 0.05) / 0.1)::INT AS t, ceil(ceil(ln(1 / 0.05) / 0.1) * ln(1 / 0.05) / (0.5 * eps * eps))::INT AS B FROM (VALUES (0.1::DOUBLE), (0.25::DOUBLE)) v(eps)")
def _guar(spark, sf):
    return spark.createDataFrame([(e, *params.guarantee(e, 0.05, 0.5, 0.1)) for e in (0.1, 0.25)], "eps double, t int, B int")


TARGETS = ["l_partkey", "l_suppkey", "l_orderkey", ["l_partkey", "l_suppkey"]]


def _multi_sql() -> str:
    parts = []
    for i, t in enumerate(TARGETS):
        t = [t] if isinstance(t, str) else t
        ctes = duck_lines(target=t, budget=1500, cap=LT)
        parts.append(f"SELECT * FROM (WITH {ctes} SELECT '{'+'.join(t)}' AS target, cur_level, (SELECT count(*) FROM counts) * (1::BIGINT << cur_level) AS estimate, (SELECT count(*) FROM by_value) AS exact FROM cur)")
    return " UNION ALL ".join(parts)


@register("multi_targets_lineitem", _multi_sql())
def _multi(spark, sf):
    df = table(spark, sf, "lineitem")
    got = build.multi(df, TARGETS, 6000, LT, MD5.seed, list(LINE_KEY))
    out = None
    for name, syn in got.items():
        one = estimate.count_distinct(syn).select(F.lit(name).alias("target"), "cur_level", "estimate").crossJoin(F.broadcast(baselines.exact(df, syn.meta.target)))
        out = one if out is None else out.unionByName(one)
    return out


MANY = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_returnflag", "l_linestatus", "l_shipdate"]
MANY = [[c] for c in MANY] + [[a, b] for i, a in enumerate(MANY) for b in MANY[i + 1 :]] + [["l_orderkey", "l_partkey", c] for c in MANY[2:]]
SWEEP, SWEEP_SHARE, SWEEP_CAP = (1, 2, 4, 8, 16, 32), 0.064, 25


def _sweep_sql() -> str:
    per = " UNION ALL ".join(
        f"SELECT {i} AS i, '{'+'.join(t)}' AS target, {MD5.duck_level('bucket')} AS lvl, n_rows FROM (SELECT {MD5.duck_bucket(t)} AS bucket, count(*) AS n_rows FROM lineitem GROUP BY {', '.join(t)})" for i, t in enumerate(MANY[: SWEEP[-1]])
    )
    ks = ", ".join(f"({k})" for k in SWEEP)
    return f"""WITH by_value AS ({per}),
costs AS (SELECT i, target, lvl, count(*) AS n, sum(least(n_rows, {SWEEP_CAP}) + CASE WHEN n_rows >= {SWEEP_CAP} THEN 1 ELSE 0 END) AS c FROM by_value GROUP BY ALL),
grid AS (SELECT k, i, target, lvl, n, greatest({SWEEP_CAP + 2}, CAST(floor({SWEEP_SHARE} * (SELECT count(*) FROM lineitem)) AS BIGINT) // k) AS b, sum(c) OVER (PARTITION BY k, i ORDER BY lvl DESC) AS above FROM costs JOIN (VALUES {ks}) v(k) ON i < k),
cur AS (SELECT k, i, any_value(b) AS b, coalesce(max(CASE WHEN above >= b THEN lvl + 1 END), 0) AS cur_level FROM grid GROUP BY k, i),
est AS (SELECT k, i, target, any_value(c.b) AS budget, any_value(cur_level) AS cur_level, coalesce(sum(n) FILTER (WHERE lvl >= cur_level), 0)::BIGINT * (1::BIGINT << any_value(cur_level)) AS estimate, sum(n)::BIGINT AS exact FROM grid JOIN cur c USING (k, i) GROUP BY k, i, target)
SELECT k, target, budget, cur_level, estimate, exact, round(greatest(estimate / exact, exact / estimate), 4) AS ratio_error FROM est"""


@register("multi_sweep", _sweep_sql())
def _sweep(spark, sf):
    """Error of each target when 1 to 32 synopses share one space: all targets are counted once, every k takes its levels from these counts."""
    from pyspark.sql import Window

    from ..functions.metrics import ratio_error

    df = table(spark, sf, "lineitem").select(*LINE_KEY, "l_returnflag", "l_linestatus", "l_shipdate")
    targets = MANY[: SWEEP[-1]]
    costs = build.level_costs(build.target_counts(df, targets, MD5), SWEEP_CAP)
    budget = int(SWEEP_SHARE * df.count())
    grid = costs.withColumn("n_syn", F.explode(F.array(*[F.lit(k) for k in SWEEP]))).where(F.col("k") < F.col("n_syn"))
    grid = grid.withColumn("budget", F.greatest(F.lit(SWEEP_CAP + 2), F.floor(F.lit(budget) / F.col("n_syn"))).cast("long"))
    grid = grid.withColumn("above", F.sum("cost").over(Window.partitionBy("n_syn", "k").orderBy(F.desc("_lvl"))))
    level = F.coalesce(F.max(F.when(F.col("above") >= F.col("budget"), F.col("_lvl") + 1)).over(Window.partitionBy("n_syn", "k")), F.lit(0))
    got = grid.withColumn("cur_level", level).groupBy("n_syn", "k", "budget", "cur_level").agg(F.coalesce(F.sum(F.when(F.col("_lvl") >= F.col("cur_level"), F.col("n_values"))), F.lit(0)).alias("kept"), F.sum("n_values").alias("exact"))
    got = got.withColumn("estimate", F.col("kept") * F.expr("shiftleft(1L, cur_level)"))
    name = F.element_at(F.array(*[F.lit("+".join(t)) for t in targets]), F.col("k") + 1)
    return got.select(F.col("n_syn").alias("k"), name.alias("target"), "budget", "cur_level", "estimate", "exact", F.round(ratio_error(F.col("estimate").cast("double"), F.col("exact").cast("double")), 4).alias("ratio_error"))


_SHARED = MANY[:8]


def _shared_sql() -> str:
    parts = []
    for t in _SHARED:
        parts.append(f"SELECT * FROM (WITH {oracles.build(LINES, t, list(LINE_KEY), '600', SWEEP_CAP, MD5)} SELECT '{'+'.join(t)}' AS target, cur_level, (SELECT count(DISTINCT ({', '.join(t)})) FROM kept WHERE l_quantity <= 25) * (1::BIGINT << cur_level) AS estimate, (SELECT count(DISTINCT ({', '.join(t)})) FROM src WHERE l_quantity <= 25) AS exact FROM cur)")
    return " UNION ALL ".join(parts)


@register("multi_shared_predicate", _shared_sql())
def _shared(spark, sf):
    """Eight synopses of one space, built together, under a predicate of their kept rows."""
    df = table(spark, sf, "lineitem")
    got = build.multi(df, _SHARED, 600 * len(_SHARED), SWEEP_CAP, MD5.seed, list(LINE_KEY))
    exact = df.where("l_quantity <= 25").agg(*[F.countDistinct(*t).alias(f"x{i}") for i, t in enumerate(_SHARED)])
    exact = exact.select(F.explode(F.array(*[F.struct(F.lit("+".join(t)).alias("target"), F.col(f"x{i}").alias("exact")) for i, t in enumerate(_SHARED)])).alias("e")).select("e.*")
    out = None
    for name, syn in got.items():
        one = estimate.count_distinct(syn, "l_quantity <= 25").select(F.lit(name).alias("target"), "cur_level", "estimate")
        out = one if out is None else out.unionByName(one)
    return out.join(F.broadcast(exact), "target")


@register("composite_part_supp", f"WITH {duck_lines(target=['l_partkey', 'l_suppkey'])} SELECT (SELECT count(*) FROM counts) * (1::BIGINT << cur_level) AS estimate, cur_level, (SELECT count(*) FROM by_value) AS exact FROM cur")
def _composite(spark, sf):
    syn = lines_syn(spark, sf, target=["l_partkey", "l_suppkey"])
    return estimate.count_distinct(syn).select("estimate", "cur_level").crossJoin(F.broadcast(baselines.exact(table(spark, sf, "lineitem"), ["l_partkey", "l_suppkey"])))


JOIN_PRED = "r_name = 'ASIA' AND o_orderdate >= CAST('2000-01-01' AS DATE)"
DIMS = [("orders", "l_orderkey", "o_orderkey"), ("customer", "o_custkey", "c_custkey"), ("nation", "c_nationkey", "n_nationkey"), ("region", "n_regionkey", "r_regionkey")]
DUCK_DIMS = " ".join(f"JOIN {t} ON {a} = {b}" for t, a, b in DIMS)


def _dims(spark, sf):
    return [(table(spark, sf, t), a, b) for t, a, b in DIMS]


JOIN_SQL = f"WITH {duck_lines()}, k AS (SELECT count(DISTINCT l_partkey) AS k FROM kept {DUCK_DIMS} WHERE {JOIN_PRED}) SELECT k * (1::BIGINT << cur_level) AS estimate, (SELECT count(DISTINCT l_partkey) FROM src {DUCK_DIMS} WHERE {JOIN_PRED}) AS exact FROM k, cur"


def _join_exact(spark, sf):
    return joins.joined(table(spark, sf, "lineitem"), _dims(spark, sf)).where(JOIN_PRED).agg(F.countDistinct("l_partkey").alias("exact"))


@register("join_replace_fact", JOIN_SQL)
def _join(spark, sf):
    return joins.count_distinct(lines_syn(spark, sf), _dims(spark, sf), JOIN_PRED).select("estimate").crossJoin(F.broadcast(_join_exact(spark, sf)))


@register("join_fk_synopsis", JOIN_SQL)
def _join_syn(spark, sf):
    syn = joins.join_synopsis(table(spark, sf, "lineitem"), _dims(spark, sf), "l_partkey", LB, LT, MD5, list(LINE_KEY))
    return estimate.count_distinct(syn, JOIN_PRED).select("estimate").crossJoin(F.broadcast(_join_exact(spark, sf)))


@register("rewrite_answer", f"WITH {duck_lines()} SELECT r_name, (count(DISTINCT l_partkey) * (1::BIGINT << any_value(cur_level)))::DOUBLE AS answer FROM kept {DUCK_DIMS}, cur WHERE l_quantity <= 25 GROUP BY r_name")
def _rewrite(spark, sf):
    c = Catalog()
    c.register(lines_syn(spark, sf))
    return answer(DistinctQuery(("l_partkey",), "l_quantity <= 25", ("r_name",), _dims(spark, sf)), c, table(spark, sf, "lineitem"))


@register("sql_view", f"WITH {duck_orders()} SELECT count(DISTINCT o_custkey) * (1::BIGINT << any_value(cur_level)) AS estimate FROM kept, cur WHERE {SINCE}")
def _view(spark, sf):
    scale = orders_syn(spark, sf).as_view("orders_synopsis")
    return spark.sql(f"SELECT count(DISTINCT o_custkey) * {scale}L AS estimate FROM orders_synopsis WHERE {SINCE}")


# Baselines one by one, over orders at a fifth of the rows.
_BASE = Workload("base", of("orders"), ORDERS, "o_custkey", ("o_orderkey",), {"since": SINCE}, (Size(share=0.05), Size(share=0.2)))
_SEEDS = (1, 2)
_PICKED = f"WITH RECURSIVE src AS MATERIALIZED ({ORDERS}), n AS (SELECT count(*) AS n FROM src), sizes AS ({oracles._sizes(_BASE.sizes)}), seeds(seed) AS (VALUES (1), (2)), {oracles.samples(_BASE)}"


def _picked(spark, sf):
    df = table(spark, sf, "orders")
    n = df.count()
    return baselines.uniform_samples(df, [s.budget(n) for s in _BASE.sizes], list(_SEEDS), ["o_orderkey"], n)


@register("base_exact", f"SELECT count(DISTINCT o_custkey) AS exact FROM orders WHERE {SINCE}")
def _b0(spark, sf):
    return baselines.exact(table(spark, sf, "orders"), "o_custkey", SINCE)


@register("base_uniform", f"{_PICKED} SELECT seed, B::INT AS B, count(*) AS r, sum(o_orderkey)::BIGINT AS keys FROM picked GROUP BY seed, B")
def _b1(spark, sf):
    return _picked(spark, sf)[0].groupBy("seed", "B").agg(F.count(F.lit(1)).alias("r"), F.sum("o_orderkey").alias("keys"))


@register("base_freqs", f"{_PICKED} SELECT seed, B::INT AS B, j, count(*) AS f FROM (SELECT seed, B, o_custkey, count(*) AS j FROM picked WHERE {SINCE} GROUP BY seed, B, o_custkey) GROUP BY seed, B, j")
def _b2(spark, sf):
    return baselines.freq_of_freq(_picked(spark, sf)[0], "o_custkey", SINCE, ("seed", "B"))


@register("base_gee_ae", f"{_PICKED}, {oracles.estimators(_BASE)} SELECT seed, B::INT AS B, n::INT AS n, r::BIGINT AS r, d::BIGINT AS d, f1::BIGINT AS f1, f2::BIGINT AS f2, round(gee, 4) AS gee, round(ae, 4) AS ae FROM solved")
def _b34(spark, sf):
    sample, n = _picked(spark, sf)
    return baselines.estimators(sample, n, "o_custkey", F.expr(SINCE)).drop("ae_clamped").withColumns({"gee": F.round("gee", 4), "ae": F.round("ae", 4)})


@register("base_naive", f"{_PICKED} SELECT seed, B::INT AS B, count(DISTINCT o_custkey) FILTER (WHERE {SINCE}) AS as_is, round(count(DISTINCT o_custkey) FILTER (WHERE {SINCE}) * any_value(n)::DOUBLE / count(*), 4) AS scaled FROM picked, n GROUP BY seed, B")
def _n1(spark, sf):
    sample, n = _picked(spark, sf)
    return baselines.naive(sample, n, "o_custkey", F.expr(SINCE)).withColumn("scaled", F.round("scaled", 4))


@register("base_prefix", "SELECT count(DISTINCT o_custkey) AS as_is FROM (SELECT * FROM orders ORDER BY o_orderkey LIMIT 500)")
def _n6(spark, sf):
    return baselines.prefix_sample(table(spark, sf, "orders"), 500, ["o_orderkey"]).agg(F.countDistinct("o_custkey").alias("as_is"))


@register("base_histogram", "WITH h AS (SELECT least(floor(l_quantity / 5), 9) AS b, count(DISTINCT l_partkey) AS ndv FROM lineitem WHERE l_quantity BETWEEN 0 AND 50 GROUP BY 1) SELECT round(sum(ndv * greatest(least((b + 1) * 5, 12.0) - greatest(b * 5, 0.0), 0) / 5), 4) AS estimate FROM h")
def _n7(spark, sf):
    return baselines.histogram_ndv(table(spark, sf, "lineitem"), "l_partkey", "l_quantity", 10, 0.0, 50.0, 0.0, 12.0).select(F.round("estimate", 4).alias("estimate"))


@register("base_sketches")
def _b5(spark, sf):
    return baselines.sketches(table(spark, sf, "lineitem"), "l_partkey")


# Maintenance: the state after changes against a build over the changed table.
_SUM = "SELECT cur_level, (SELECT count(*) FROM counts) AS kept_values, (SELECT sum(n_rows)::BIGINT FROM counts) AS n_rows, (SELECT sum(o_orderkey)::BIGINT FROM kept) AS keys, (SELECT round(sum(o_totalprice), 2) FROM kept) AS price FROM cur"


def _state(syn):
    rows = syn.rows.agg(F.sum("o_orderkey").alias("keys"), F.round(F.sum("o_totalprice"), 2).alias("price"))
    return syn.counts.agg(F.lit(syn.meta.cur_level).alias("cur_level"), F.count(F.lit(1)).alias("kept_values"), F.sum("n_rows").alias("n_rows")).crossJoin(F.broadcast(rows))


@register("maintain_insert", f"WITH {duck_orders()} {_SUM}")
def _insert(spark, sf):
    t = table(spark, sf, "orders")
    syn = build.two_phase(t.where("o_orderkey % 4 = 0"), "o_custkey", B, T, MD5, ["o_orderkey"])
    for k in (1, 2, 3):
        syn = maintain.insert(syn, t.where(f"o_orderkey % 4 = {k}"), k)
    return _state(syn)



@register("maintain_delete_uncapped", f"WITH {duck_orders(budget=B, cap=1000, src=ORDERS)}, gone AS (SELECT * FROM kept WHERE o_orderkey % 20 <> 0) SELECT (SELECT cur_level FROM cur) AS cur_level, count(DISTINCT o_custkey) AS kept_values, count(*) AS n_rows, sum(o_orderkey)::BIGINT AS keys, round(sum(o_totalprice), 2) AS price FROM gone")
def _delete(spark, sf):
    t = table(spark, sf, "orders")
    syn = orders_syn(spark, sf, cap=1000)
    return _state(maintain.delete(syn, t.where("o_orderkey % 20 = 0")))


@register("maintain_update", f"WITH {duck_orders(cap=1000)}, changed AS (SELECT * REPLACE (CASE WHEN o_orderkey % 10 = 1 THEN o_totalprice + 1 ELSE o_totalprice END AS o_totalprice) FROM kept) SELECT (SELECT cur_level FROM cur) AS cur_level, count(DISTINCT o_custkey) AS kept_values, count(*) AS n_rows, sum(o_orderkey)::BIGINT AS keys, round(sum(o_totalprice), 2) AS price FROM changed")
def _update(spark, sf):
    t = table(spark, sf, "orders").where("o_orderkey % 10 = 1")
    return _state(maintain.update(orders_syn(spark, sf, cap=1000), t, t.withColumn("o_totalprice", F.col("o_totalprice") + 1)))


@register("maintain_retarget", f"WITH {duck_orders(cap=1000, src='SELECT * REPLACE (CASE WHEN o_orderkey % 20 = 3 THEN (o_custkey + 7) % 1500 ELSE o_custkey END AS o_custkey) FROM orders')} {_SUM}")
def _retarget(spark, sf):
    t = table(spark, sf, "orders").where("o_orderkey % 20 = 3")
    return _state(maintain.update(orders_syn(spark, sf, cap=1000), t, t.withColumn("o_custkey", (F.col("o_custkey") + 7) % 1500)))


@register("maintain_delete_capped", f"WITH {duck_orders(cap=5)}, live AS (SELECT o_custkey, count(*) AS n_rows FROM orders JOIN (SELECT o_custkey FROM counts) USING (o_custkey) WHERE o_orderkey % 3 <> 0 GROUP BY o_custkey) SELECT o_custkey, n_rows FROM live")
def _delete_capped(spark, sf):
    t = table(spark, sf, "orders").where("o_orderkey % 3 = 0")
    return maintain.delete(orders_syn(spark, sf, cap=5), t).counts.select("o_custkey", "n_rows")


@register("survivors_orders", f"WITH {duck_orders()}, v AS (SELECT n_rows, lvl >= cur_level AS ok FROM by_value, cur) SELECT round(avg(ok::INT), 6) AS values_share, round(sum(n_rows) FILTER (WHERE ok)::DOUBLE / sum(n_rows), 6) AS rows_share FROM v")
def _survivors(spark, sf):
    from ..functions.metrics import survivors

    syn = orders_syn(spark, sf)
    df = table(spark, sf, "orders")
    marked = df.withColumn("_bucket", MD5.bucket(df, ["o_custkey"]))
    return survivors(marked, "_bucket", 1 << (60 - syn.meta.cur_level), "o_custkey").select(F.round("values_share", 6).alias("values_share"), F.round("rows_share", 6).alias("rows_share"))


# Reports.
_SESS = "SELECT *, user_id::VARCHAR || '-' || (sum(CASE WHEN pause THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING))::BIGINT AS session FROM (SELECT *, epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) >= 21600000000 AS pause FROM events)"
_PER = """per AS (
  SELECT session, count(*) AS n, min(epoch_us(ts)) AS began, (max(epoch_us(ts)) - min(epoch_us(ts))) / 1e6 AS seconds,
         max((event_type = 'error')::INT) AS has_error, max((event_type = 'purchase')::INT) AS has_purchase,
         sum(CASE WHEN event_type = 'purchase' THEN value END) AS bought,
         (min(CASE WHEN event_type = 'purchase' THEN epoch_us(ts) END) - min(epoch_us(ts))) / 1e6 AS to_purchase
  FROM {rows} GROUP BY session
)"""


def _fields_sql(scale: str, key: str = "", only: tuple = tuple(reports.FIELDS)) -> str:
    values = {"sessions": f"count(*) * {scale}", "events": f"sum(n) * {scale}", "mean_events": "avg(n)", "mean_seconds": "avg(seconds)", "max_seconds": "max(seconds)", "error_share": "avg(has_error)", "purchase_share": "avg(has_purchase)", "mean_bought": "avg(bought)", "mean_to_purchase": "avg(to_purchase)"}
    group = f"GROUP BY {key.split(' AS ')[0]}" if key else ""
    return " UNION ALL ".join(f"SELECT {key + ', ' if key else ''}'{f}' AS field, round(({values[f]})::DOUBLE, 4) AS value FROM per {group}" for f in only)


_SYN_EV = oracles.build(_SESS, ["session"], ["event_id"], "1500", 25, MD5)
_HOURS = ("sessions", "mean_events", "mean_seconds", "error_share")
_HOUR = "hour(make_timestamp(began))::INT AS hour"


def _session_syn(spark, sf, budget=1500):
    return build.two_phase(reports.sessions(table(spark, sf, "events")), "session", budget, 25, MD5, ["event_id"])


def _rounded(df: DataFrame) -> DataFrame:
    """Four places as the SQL rounds: the product with 10^4 to a whole number, halves away from zero."""
    v = F.col("value").cast("double")
    whole = F.signum(v) * F.floor(F.abs(v) * 1e4 + 0.5).cast("double")
    return df.withColumn("value", F.when(F.abs(v) < 1e11, whole / 1e4).otherwise(v))


@register("report_sessions_exact", f"WITH src AS ({_SESS}), {_PER.format(rows='src')} {_fields_sql('1')}")
def _r1(spark, sf):
    return _rounded(reports.exact_report(reports.sessions(table(spark, sf, "events"))))


@register("report_sessions_syn", f"WITH {_SYN_EV}, {_PER.format(rows='kept')} {_fields_sql('(SELECT 1::BIGINT << cur_level FROM cur)')}")
def _r2(spark, sf):
    return _rounded(reports.by_session(_session_syn(spark, sf)))


_EV_SAMPLE = f"WITH RECURSIVE src AS MATERIALIZED ({_SESS}), n AS (SELECT count(*) AS n FROM src), sizes AS (SELECT 500 AS B), seeds(seed) AS (VALUES (1)), {oracles.samples(Workload('ev', of('events'), '', 'session', ('event_id',)))}"


@register("report_sessions_rowsample", f"{_EV_SAMPLE}, {_PER.format(rows='picked')} {_fields_sql('(SELECT n::DOUBLE / 500 FROM n)')}")
def _r3(spark, sf):
    df = reports.sessions(table(spark, sf, "events"))
    n = df.count()
    return _rounded(reports.row_sample_report(baselines.uniform_sample(df, 500, 1, ["event_id"]), n))


@register("report_hour_exact", f"WITH src AS ({_SESS}), {_PER.format(rows='src')} {_fields_sql('1', _HOUR, _HOURS)}")
def _r4(spark, sf):
    return _rounded(reports.time_of_day(reports.sessions(table(spark, sf, "events"))))


@register("report_hour_syn", f"WITH {_SYN_EV}, {_PER.format(rows='kept')} {_fields_sql('(SELECT 1::BIGINT << cur_level FROM cur)', _HOUR, _HOURS)}")
def _r5(spark, sf):
    syn = _session_syn(spark, sf)
    return _rounded(reports.time_of_day(syn.rows, syn.scale))


@register("report_window_syn", f"WITH {_SYN_EV} SELECT strftime(time_bucket(INTERVAL 1 DAY, ts), '%Y-%m-%d %H:%M:%S') AS start, count(DISTINCT session) * (1::BIGINT << any_value(cur_level)) AS sessions FROM kept, cur GROUP BY 1")
def _r6(spark, sf):
    syn = _session_syn(spark, sf)
    return reports.by_window(syn.rows, syn.scale, "1 day")


@register("report_conversations_syn", f"WITH {oracles.build('SELECT * FROM conversations', ['conv_id'], ['conv_id', 'turn'], '120', 25, MD5)} SELECT (count(DISTINCT conv_id) * (1::BIGINT << any_value(cur_level))) AS conversations, round(count(*)::DOUBLE / count(DISTINCT conv_id), 6) AS mean_turns FROM kept, cur")
def _r7(spark, sf):
    syn = build.two_phase(table(spark, sf, "conversations"), "conv_id", 120, 25, MD5, ["conv_id", "turn"])
    return syn.rows.agg((F.countDistinct("conv_id") * F.lit(syn.scale)).alias("conversations"), F.round(F.count(F.lit(1)) / F.countDistinct("conv_id"), 6).alias("mean_turns"))


@register("report_average_error", f"""WITH {_SYN_EV}, {_PER.format(rows='kept')}, est AS ({_fields_sql('(SELECT 1::BIGINT << cur_level FROM cur)')}),
per2 AS (SELECT * FROM (WITH {_PER.format(rows='src')} SELECT * FROM per)), ex AS ({_fields_sql('1').replace('FROM per ', 'FROM per2 ')})
SELECT round(avg(abs(est.value - ex.value) / ex.value), 4) AS mean_rel_error FROM est JOIN ex USING (field)""")
def _r8(spark, sf):
    from ..functions.metrics import field_mean

    est, ex = QUERIES["report_sessions_syn"](spark, sf), QUERIES["report_sessions_exact"](spark, sf)
    both = est.withColumnRenamed("value", "estimate").join(ex.withColumnRenamed("value", "exact"), "field")
    return field_mean(both).select(F.round("mean_rel_error", 4).alias("mean_rel_error"))


# Stored reports by size: every field, five sizes, seven seeds.
REPORT_SIZES = (0.01, 0.02, 0.05, 0.1, 0.25)
REPORTS = Workload("reports", lambda spark, sf: reports.sessions(table(spark, sf, "events")), _SESS, "session", ("event_id",), sizes=tuple(Size(share=s, cap=25) for s in REPORT_SIZES))
ORDER_FIELDS = {"orders": "count(*)", "mean_lines": "avg(n)", "max_lines": "max(n)", "mean_quantity": "avg(quantity)", "mean_price": "avg(price)", "returned_share": "avg(returned)"}
ORDERS_AS_SESSIONS = Workload("orders_as_sessions", of("lineitem"), LINES, "l_orderkey", LINE_KEY, sizes=REPORTS.sizes)


def _errors(est: DataFrame, exact: DataFrame) -> DataFrame:
    """B, seed, field, estimate, exact and the relative error of each field."""
    from ..functions.metrics import rel_error

    both = est.withColumnRenamed("value", "estimate").join(F.broadcast(exact.withColumnRenamed("value", "exact")), "field")
    return both.withColumn("rel_error", rel_error(F.col("estimate"), F.col("exact")))


def report_errors(df: DataFrame) -> DataFrame:
    """The errors of all fields at every size and seed, in one plan over one count by session."""
    from . import workloads

    kept = workloads.kept_rows(df, REPORTS)
    keys = ("seed", "B", "cur_level")
    per = kept.withColumn("session", F.concat_ws("|", "session", *keys)).withColumn("_k", F.struct(*keys))
    per = reports.per_session(per, F.first("_k").alias("_k")).select("*", "_k.*")
    got = reports.fields(per, 1, keys)
    scaled = F.when(F.col("field").isin("sessions", "events"), F.col("value") * F.expr("shiftleft(1L, cur_level)")).otherwise(F.col("value"))
    return _errors(got.select("seed", "B", "field", scaled.alias("value")), reports.exact_report(df))


def _report_sql() -> str:
    per = _PER.format(rows="src")[len("per AS (") : -1]
    kept = _PER.format(rows="kept")[len("per AS (") : -1].replace("SELECT session", "SELECT seed, B, any_value(cur_level) AS cur_level, session").replace("GROUP BY session", "GROUP BY seed, B, t, session")
    values = {"sessions": "count(*)", "events": "sum(n)", "mean_events": "avg(n)", "mean_seconds": "avg(seconds)", "max_seconds": "max(seconds)", "error_share": "avg(has_error)", "purchase_share": "avg(has_purchase)", "mean_bought": "avg(bought)", "mean_to_purchase": "avg(to_purchase)"}
    est = " UNION ALL ".join(f"SELECT seed, B, '{f}' AS field, ({e}{' * (1::BIGINT << any_value(cur_level))' if f in ('sessions', 'events') else ''})::DOUBLE AS estimate FROM mine GROUP BY seed, B" for f, e in values.items())
    exact = " UNION ALL ".join(f"SELECT '{f}' AS field, ({e})::DOUBLE AS exact FROM whole" for f, e in values.items())
    return f"WITH {oracles.grid(REPORTS)}, mine AS ({kept}), whole AS ({per}), est AS ({est}), ex AS ({exact}), errors AS (SELECT *, CASE WHEN exact = 0 THEN CASE WHEN estimate = 0 THEN 0.0 END ELSE abs(estimate - exact) / abs(exact) END AS rel_error FROM est JOIN ex USING (field))"


@register("report_sweep_fields", f"{_report_sql()} SELECT B, field, round(avg(rel_error), 4) AS mean_error, round(max(rel_error), 4) AS worst_error FROM errors GROUP BY B, field")
def _rs1(spark, sf):
    """Error of every field by the synopsis's size, over seven seeds."""
    got = report_errors(REPORTS.source(spark, sf))
    return got.groupBy("B", "field").agg(F.round(F.avg("rel_error"), 4).alias("mean_error"), F.round(F.max("rel_error"), 4).alias("worst_error"))


@register("report_sweep_mean", f"{_report_sql()} SELECT B, round(avg(rel_error), 4) AS mean_rel_error FROM errors GROUP BY B")
def _rs2(spark, sf):
    """Mean error over fields and seeds by the synopsis's size."""
    from ..functions.metrics import field_mean

    return field_mean(report_errors(REPORTS.source(spark, sf)), "B").withColumn("mean_rel_error", F.round("mean_rel_error", 4))


def _order_sql() -> str:
    per = "SELECT {k}l_orderkey, count(*) AS n, sum(l_quantity) AS quantity, sum(l_extendedprice) AS price, max((l_returnflag = 'R')::INT) AS returned FROM {t} GROUP BY {k2}l_orderkey"
    est = " UNION ALL ".join(f"SELECT seed, B, '{f}' AS field, ({e}{' * (1::BIGINT << any_value(cur_level))' if f == 'orders' else ''})::DOUBLE AS estimate FROM mine GROUP BY seed, B" for f, e in ORDER_FIELDS.items())
    exact = " UNION ALL ".join(f"SELECT '{f}' AS field, ({e})::DOUBLE AS exact FROM whole" for f, e in ORDER_FIELDS.items())
    mine = per.format(k="seed, B, any_value(cur_level) AS cur_level, ", k2="seed, B, t, ", t="kept")
    return f"WITH {oracles.grid(ORDERS_AS_SESSIONS)}, mine AS ({mine}), whole AS ({per.format(k='', k2='', t='src')}), est AS ({est}), ex AS ({exact}) SELECT B, field, round(avg(abs(estimate - exact) / exact), 4) AS mean_error FROM est JOIN ex USING (field) GROUP BY B, field"


@register("report_sweep_orders", _order_sql())
def _rs3(spark, sf):
    """The same over orders, each taken as a session of its lines."""
    from . import workloads

    df = table(spark, sf, "lineitem")
    per = lambda rows, *keys: rows.groupBy(*keys, "l_orderkey").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("quantity"), F.sum("l_extendedprice").alias("price"), F.max((F.col("l_returnflag") == "R").cast("int")).alias("returned"))
    values = lambda rows, *keys: rows.groupBy(*keys).agg(*[F.expr(e).cast("double").alias(f) for f, e in ORDER_FIELDS.items()]).unpivot(list(keys), list(ORDER_FIELDS), "field", "value")
    got = values(per(workloads.kept_rows(df, ORDERS_AS_SESSIONS), "seed", "B", "cur_level"), "seed", "B", "cur_level")
    got = got.withColumn("value", F.when(F.col("field") == "orders", F.col("value") * F.expr("shiftleft(1L, cur_level)")).otherwise(F.col("value"))).drop("cur_level")
    return _errors(got, values(per(df))).groupBy("B", "field").agg(F.round(F.avg("rel_error"), 4).alias("mean_error"))


# Trials: means, tails, coverage, factors.
@register("trials_w3", f"SELECT method, pred, B, round(avg(ratio_error), 4) AS mean_ratio, round(quantile_cont(ratio_error, 0.95), 4) AS p95_ratio, max(ratio_error) AS worst_ratio FROM ({oracles.compare(W3)}) GROUP BY ALL")
def _trials(spark, sf):
    from . import workloads

    got = workloads.compare(spark, sf, W3)
    return got.groupBy("method", "pred", "B").agg(F.round(F.avg("ratio_error"), 4).alias("mean_ratio"), F.round(F.expr("percentile(ratio_error, 0.95)"), 4).alias("p95_ratio"), F.max("ratio_error").alias("worst_ratio"))


@register("coverage_w1", f"SELECT method, B, avg((abs(estimate - exact) / exact <= 0.1)::INT) AS covered FROM ({oracles.compare(W1)}) GROUP BY ALL")
def _coverage(spark, sf):
    from ..functions.metrics import coverage
    from . import workloads

    return coverage(workloads.compare(spark, sf, W1), 0.1, "method", "B")


# Sizes of the guarantee for an error of a quarter with probability 0.9, times 1 to 8 for its hidden constant.
_GUARANTEED = [params.guarantee(0.25, 0.1, 0.5, 0.2, 1, c2) for c2 in (1, 2, 4, 8)]
A4 = Workload("a4", of("lineitem"), LINES, "l_partkey", LINE_KEY, {"half": "l_quantity <= 10"}, tuple(Size(rows=b, cap=t) for t, b in _GUARANTEED))


@register("a4_coverage", f"SELECT B, avg((abs(estimate - exact) / exact <= 0.25)::INT) AS covered FROM ({oracles.compare(A4)}) WHERE method = 'synopsis' GROUP BY ALL")
def _a4(spark, sf):
    from ..functions.metrics import coverage
    from . import workloads

    return coverage(workloads.compare(spark, sf, A4).where("method = 'synopsis'"), 0.25, "B")


A4_W1 = Workload("a4_w1", of("orders"), ORDERS, "o_custkey", ("o_orderkey",), {"since": SINCE}, tuple(Size(rows=b, cap=t) for t, b in _GUARANTEED))


@register("a4_coverage_w1", f"SELECT B, avg((abs(estimate - exact) / exact <= 0.25)::INT) AS covered FROM ({oracles.compare(A4_W1)}) WHERE method = 'synopsis' GROUP BY ALL")
def _a4_w1(spark, sf):
    from ..functions.metrics import coverage
    from . import workloads

    return coverage(workloads.compare(spark, sf, A4_W1).where("method = 'synopsis'"), 0.25, "B")


@register("factor_w3", f"WITH e AS (SELECT method, pred, B, avg(ratio_error) AS m FROM ({oracles.compare(W3)}) GROUP BY ALL), s AS (SELECT pred, B, m FROM e WHERE method = 'synopsis') SELECT method, pred, B, round(CASE WHEN s.m = 1 THEN CASE WHEN e.m > 1 THEN 'inf'::DOUBLE ELSE 1 END ELSE (e.m - 1) / (s.m - 1) END, 3) AS factor FROM e JOIN s USING (pred, B) WHERE method <> 'synopsis'")
def _factor(spark, sf):
    """How many times larger the percentage error of a row sample's estimator is than the synopsis's."""
    from . import workloads

    e = workloads.compare(spark, sf, W3).groupBy("method", "pred", "B").agg(F.avg("ratio_error").alias("m"))
    s = e.where("method = 'synopsis'").select("pred", "B", F.col("m").alias("s"))
    factor = F.when(F.col("s") == 1, F.when(F.col("m") > 1, F.lit(float("inf"))).otherwise(F.lit(1.0))).otherwise((F.col("m") - 1) / (F.col("s") - 1))
    return e.where("method <> 'synopsis'").join(s, ["pred", "B"]).select("method", "pred", "B", F.round(factor, 3).alias("factor"))


@register("nulls_one_scan", f"WITH {oracles.build('SELECT * REPLACE (CASE WHEN l_linenumber = 1 THEN NULL ELSE l_suppkey + 1152921504606846976 END AS l_suppkey) FROM lineitem', ['l_partkey'], ['l_orderkey', 'l_partkey', 'l_linenumber', 'l_extendedprice'], str(LB), LT, MD5)} SELECT l_partkey, l_suppkey, slot::INT AS slot FROM kept")
def _nulls(spark, sf):
    """A single scan over integers above 2^53 beside nulls."""
    df = table(spark, sf, "lineitem").withColumn("l_suppkey", F.when(F.col("l_linenumber") != 1, F.col("l_suppkey") + (1 << 60)))
    got = build.one_scan(df, "l_partkey", LB, LT, MD5, ["l_orderkey", "l_partkey", "l_linenumber", "l_extendedprice"])
    return got.rows.select("l_partkey", "l_suppkey", F.col("_slot").alias("slot"))


@register("cap_reservoir", "SELECT l_suppkey, least(count(*), 20) AS n FROM lineitem GROUP BY l_suppkey")
def _reservoir(spark, sf):
    got = build.reservoir(table(spark, sf, "lineitem").select(*LINE_KEY), ["l_suppkey"], 20, list(LINE_KEY))
    return got.groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n"))


@register("route_targets")
def _route(spark, sf):
    df = table(spark, sf, "lineitem")
    c = Catalog(baselines.uniform_sample(df, 3000, 1, list(LINE_KEY)), df.count())
    c.register(lines_syn(spark, sf))
    one, two = c.count_distinct("l_partkey"), c.count_distinct("l_shipdate")
    return one.withColumn("target", F.lit("l_partkey")).unionByName(two.withColumn("target", F.lit("l_shipdate")))


COIN_RATE, FIRST_COME, TAIL = 0.02, 500, 2000


def coin() -> F.Column:
    """A number in [0, 1) for each word, from its place."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", F.lit("coin"), F.col("doc_id").cast("string"), F.col("pos").cast("string"))), 1, 15), 16, 10).cast("long").cast("double") / F.lit(float(1 << 60))


@register(
    "control_coin_flip",
    f"""WITH w AS MATERIALIZED ({DUCK_WORDS}),
per AS (SELECT word, count(*) AS n, min(CAST('0x' || substr(md5('coin|' || doc_id || '|' || pos), 1, 15) AS BIGINT)::DOUBLE / {float(1 << 60)!r}) < {COIN_RATE}::DOUBLE AS coin_flip, row_number() OVER (ORDER BY min((doc_id, pos))) <= {FIRST_COME} AS first_come, true AS everything FROM w GROUP BY word),
late AS (SELECT DISTINCT word FROM (SELECT word FROM w ORDER BY doc_id DESC, pos DESC LIMIT {TAIL})),
each AS (SELECT 'coin_flip' AS control, n, word, coin_flip AS held FROM per UNION ALL SELECT 'first_come', n, word, first_come FROM per UNION ALL SELECT 'all', n, word, everything FROM per)
SELECT control, round(coalesce(avg(n) FILTER (WHERE held), 0), 9) AS mean_rows, round((count(*) FILTER (WHERE held AND l.word IS NOT NULL))::DOUBLE / count(*) FILTER (WHERE l.word IS NOT NULL), 9) AS late_share
FROM each LEFT JOIN late l USING (word) GROUP BY control""",
)
def _n2(spark, sf):
    """Share of frequent values held by both ways of sampling: a coin for each row, and the first to come.

    Over all words, in the order of document and place.  A value gets in with the
    first of its coins that falls right, so it is held if any of them does; the
    first to come are those with the earliest first rows.  late_share is the share
    held of the values among the last TAIL words.
    """
    rows = words(spark, sf)
    place = F.struct("doc_id", "pos")
    per = rows.groupBy("word").agg(F.count(F.lit(1)).alias("n"), (F.min(coin()) < COIN_RATE).alias("coin_flip"), F.min(place).alias("_first"))
    early = per.orderBy("_first").limit(FIRST_COME).select("word", F.lit(True).alias("first_come"))
    last = rows.orderBy(F.desc("doc_id"), F.desc("pos")).limit(TAIL).select("word").distinct().withColumn("_late", F.lit(True))
    per = per.join(F.broadcast(early), "word", "left").join(F.broadcast(last), "word", "left").withColumn("all", F.lit(True))
    held = [F.struct(F.lit(c).alias("control"), F.coalesce(c, F.lit(False)).alias("held")) for c in ("coin_flip", "first_come", "all")]
    each = per.select("n", F.coalesce("_late", F.lit(False)).alias("late"), F.explode(F.array(*held)).alias("e")).select("n", "late", "e.control", "e.held")
    mean = F.coalesce(F.avg(F.when(F.col("held"), F.col("n"))), F.lit(0.0))
    return each.groupBy("control").agg(F.round(mean, 9).alias("mean_rows"), F.round(F.count_if(F.col("held") & F.col("late")) / F.count_if(F.col("late")), 9).alias("late_share"))
