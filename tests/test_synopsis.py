"""The synopsis: worked example, equivalences, laws, edges and plans."""

import random

import pytest
from pyspark.sql import functions as F

from dvq.functions import metrics, params
from dvq.functions.hashing import LevelHash, canonical
from dvq.operators import baselines, build, estimate, maintain, merge, synopsis
from dvq.plans.catalog import Catalog
from dvq.reference import Pairing, coin_flip_build, first_come_build, scan_build
from dvq.sources import store

TRACE = [5, 3, 3, 8, 2, 7, 8, 3, 3, 5, 3, 9]
LEVELS = {5: 0, 3: 2, 8: 0, 2: 1, 7: 0, 9: 1}


def test_worked_trace():
    for seed in range(20):
        last = list(scan_build(list(enumerate(TRACE)), lambda r: r[1], LEVELS.get, 7, 3, random.Random(seed)))[-1]
        assert last.level == 1 and set(last.kept) == {2, 3, 9} and last.seen == {3: 5, 2: 1, 9: 1}
        assert len(last.kept[3]) == 3 and all(v == 3 for _, v in last.kept[3])
        assert len(last.kept) * 2**last.level == 6 == len(set(TRACE))


def table(spark, rows):
    return spark.createDataFrame(rows, "rid long, v long, x int")


def state(syn):
    return syn.meta.cur_level, {(r["v"], r["n_rows"], r["n_kept"]) for r in syn.counts.collect()}, {(r["rid"], r["v"]) for r in syn.rows.collect()}


def drawn(seed, n, d):
    r = random.Random(seed)
    return [(i, int(d * r.random() ** 2), r.randrange(10)) for i in range(n)]


@pytest.mark.parametrize("seed,n,d,cap,budget", [(1, 300, 80, 3, 30), (2, 200, 150, 1, 12), (3, 400, 40, 5, 60), (4, 50, 50, 5, 1000)])
def test_batch_equals_scan_in_any_order(spark, seed, n, d, cap, budget):
    h = LevelHash.linear(10, seed)
    rows = drawn(seed, n, d)
    df = table(spark, rows)
    syn = build.two_phase(df, "v", budget, cap, h, ["rid"])
    level_of = lambda v: h.bits - ((v * h.alpha + h.beta) & 1023).bit_length()
    for order in range(3):
        random.Random(order).shuffle(rows)
        last = list(scan_build(rows, lambda r: r[1], level_of, budget, cap, random.Random(order)))[-1]
        assert last.level == syn.meta.cur_level
        assert {(v, last.seen[v], len(k)) for v, k in last.kept.items()} == state(syn)[1]


def test_merge_and_single_scan_equal_the_build(spark):
    h = LevelHash.md5_60(5)
    df = table(spark, drawn(7, 600, 120))
    whole = state(build.two_phase(df, "v", 60, 4, h, ["rid"]))
    parts = [build.two_phase(df.where(F.col("rid") % 3 == k), "v", 60, 4, h, ["rid"]) for k in range(3)]
    assert state(merge.merge(*parts)) == whole
    assert state(merge.merge(parts[2], merge.merge(parts[1], parts[0]))) == whole
    for k, fan_in in ((1, 1), (5, 2)):
        assert state(build.one_scan(df.repartition(k), "v", 60, 4, h, ["rid"], fan_in)) == whole
    assert state(build.two_phase(df, "v", 60, 4, h, ["rid"], floor=build.safe_floor(df, "v", 60))) == whole
    wide = build.two_phase(df, "v", 300, 4, h, ["rid"])
    assert state(synopsis.shrink(wide, 60)) == whole
    with pytest.raises(ValueError):
        merge.merge(parts[0], build.two_phase(df, "v", 60, 5, h, ["rid"]))


def test_edges(spark):
    h = LevelHash.md5_60(1)
    empty = table(spark, [])
    syn = build.two_phase(empty, "v", 20, 3, h, ["rid"])
    assert estimate.count_distinct(syn).first()["estimate"] == 0 and syn.meta.cur_level == 0
    nulls = table(spark, [(1, None, 0), (2, None, 1)])
    assert estimate.count_distinct(build.two_phase(nulls, "v", 20, 3, h, ["rid"])).first()["estimate"] == 0
    hot = table(spark, [(i, 4, i % 5) for i in range(500)])
    one = build.two_phase(hot, "v", 20, 3, h, ["rid"])
    assert state(one)[1] == {(4, 500, 3)}
    text = spark.createDataFrame([(1, ""), (2, "ü|x"), (3, None), (4, "ü|x")], "rid long, v string")
    assert estimate.count_distinct(build.two_phase(text, "v", 20, 3, h, ["rid"])).first()["estimate"] == 2
    whole = build.two_phase(table(spark, drawn(1, 100, 30)), "v", 10_000, None, h, ["rid"])
    want = whole.rows.where("x < 3").select("v").distinct().count()
    got = estimate.count_distinct(whole, "x < 3").first()
    assert got["estimate"] == want and got["cur_level"] == 0
    assert estimate.count_distinct(whole, "x > 100").first()["estimate"] == 0
    with pytest.raises(ValueError):
        build.two_phase(hot, "v", 4, 3, h, ["rid"])
    with pytest.raises(ValueError):
        LevelHash.linear(40, 1)
    with pytest.raises(Exception):
        build.two_phase(table(spark, [(1, -5, 0)]), "v", 20, 3, LevelHash.linear(5, 1), ["rid"]).rows.collect()


def test_canonical_text(spark):
    df = spark.createDataFrame([("a|b", "c", 0.0), ("a", "b|c", -0.0)], "p string, q string, d double")
    texts = [r[0] for r in df.select(canonical(df, ["p", "q"])).collect()]
    assert texts[0] != texts[1]
    assert len({r[0] for r in df.select(canonical(df, ["d"])).collect()}) == 1


@pytest.mark.parametrize("kind", ["linear", "md5_60", "xx64"])
def test_level_frequencies(spark, kind):
    h = LevelHash.of(kind, 3, 12)
    df = spark.range(4096)
    got = {r[0]: r[1] for r in df.select(h.level(h.bucket(df, ["id"])).alias("l")).groupBy("l").count().collect()}
    for level in range(5):
        want = 4096 / 2 ** (level + 1)
        assert abs(got.get(level, 0) - want) <= 5 * want**0.5


def test_pairs_are_not_independent_under_the_linear_hash():
    """Codes half a domain apart share high levels four times as often as independent ones."""
    m, both = 8, {1: 0, 64: 0, 128: 0}
    for d in both:
        for alpha in range(1, 2**m):
            for beta in range(2**m):
                both[d] += max(beta, (alpha * d + beta) % 2**m) < 2 ** (m - 3)
    total = (2**m - 1) * 2**m
    assert abs(both[1] / total - 1 / 64) < 0.002 and abs(both[64] / total - 2 / 64) < 0.004 and abs(both[128] / total - 4 / 64) < 0.006


def test_kept_rows_of_a_capped_value_are_uniform(spark):
    df = table(spark, [(i, 1, 0) for i in range(200)])
    hits = [0] * 200
    from dvq.functions.hashing import priority

    cols = [priority(df, ["rid"], s).alias(f"p{s}") for s in range(150)]
    rows = df.select("rid", *cols).collect()
    for s in range(150):
        for r in sorted(rows, key=lambda r: r[f"p{s}"])[:20]:
            hits[r["rid"]] += 1
    chi = sum((x - 15) ** 2 / 15 for x in hits) * 200 / 180
    assert chi < 199 + 4 * (2 * 199) ** 0.5


def test_pairing_keeps_samples_uniform():
    trials, hits = 20_000, {}
    for t in range(trials):
        r = random.Random(f"pairing-{t}")
        p = Pairing(5, 0, [], 0, 0, r)
        for k in range(20):
            p.insert(k)
        for k in range(0, 20, 2):
            p.delete(k)
        for k in range(20, 32):
            p.insert(k)
        for k in (1, 21, 25):
            p.delete(k)
        assert p.n == 19 and len(p.kept) <= 5
        for k in p.kept:
            hits[k] = hits.get(k, 0) + 1
    mean = sum(hits.values()) / 19
    chi = sum((x - mean) ** 2 / mean for x in hits.values())
    assert len(hits) == 19 and chi < 50


def test_maintenance(spark):
    h = LevelHash.md5_60(9)
    rows = drawn(11, 500, 90)
    df = table(spark, rows)
    whole = build.two_phase(df, "v", 80, 6, h, ["rid"])
    syn = build.two_phase(df.where("rid < 100"), "v", 80, 6, h, ["rid"])
    syn = maintain.insert(syn, df.where("rid BETWEEN 100 AND 350"), 1)
    syn = maintain.insert(syn, df.where("rid > 350"), 2)
    assert state(syn) == state(whole)
    assert maintain.insert(syn, df.where("rid > 350"), 2) is syn  # a repeated batch
    gone = maintain.delete(syn, df.where("rid % 3 = 0"), 3)
    live = {}
    for rid, v, _ in rows:
        if rid % 3:
            live[v] = live.get(v, 0) + 1
    for r in gone.counts.collect():
        assert r["n_rows"] == live[r["v"]] and r["n_kept"] <= min(6, r["n_rows"])
    assert all(r["rid"] % 3 for r in gone.rows.collect())
    with pytest.raises(ValueError):
        merge.merge(gone, whole)
    again = maintain.insert(gone, df.where("rid % 3 = 0"), 4)
    counts = {r["v"]: r["n_rows"] for r in again.counts.collect()}
    assert all(counts[r["v"]] == r["n_rows"] for r in whole.counts.collect() if r["v"] in counts)
    assert not maintain.needs_rescan(whole)


def test_store(spark, tmp_path):
    syn = build.two_phase(table(spark, drawn(3, 400, 200)), "v", 60, 3, LevelHash.md5_60(2), ["rid"])
    path = str(tmp_path / "s")
    back = store.save(syn, path)
    assert state(back) == state(syn)
    up = store.raise_lazy(spark, path, syn.meta.cur_level + 1)
    assert state(up) == state(syn.raised(syn.meta.cur_level + 1))
    assert store.vacuum(spark, path) > 0
    assert state(store.load(spark, path)) == state(up)


def test_parameters_and_measures(spark):
    assert params.cap_for(0.02, 10_000) == 100 and params.cap_for(0.02, 500) == 10 and params.cap_for(None, 500) == 1
    t, b = params.guarantee(0.1, 0.05, 0.5, 0.1)
    assert t == 30 and b > 15_000
    r = spark.createDataFrame([(0.0, 0.0), (0.0, 5.0), (10.0, 5.0), (5.0, 10.0)], "e double, a double")
    assert [x[0] for x in r.select(metrics.ratio_error(F.col("e"), F.col("a"))).collect()] == [1.0, float("inf"), 2.0, 2.0]
    assert metrics.error_factor(1.5, 1.02) == pytest.approx(25.0)


def test_estimators_at_the_edges(spark):
    sample = spark.createDataFrame([(i, 1, 10) for i in range(10)], "v long, seed int, B int")
    got = baselines.estimators(sample, 1000, "v").first()
    assert got["ae_clamped"] and got["ae"] == 1000 and got["gee"] == pytest.approx(100.0)
    same = spark.createDataFrame([(1, 1, 10)] * 10, "v long, seed int, B int")
    got = baselines.estimators(same, 1000, "v").first()
    assert got["ae"] == 1 and got["gee"] == 1


def test_controls_lean_as_said():
    rng = random.Random(4)
    rows = [0] * 500 + list(range(1, 501))
    rng.shuffle(rows)
    assert sum(0 in coin_flip_build(rows, lambda x: x, 0.05, random.Random(s)) for s in range(30)) == 30
    late = first_come_build(list(range(1000)), lambda x: x, 100)
    assert max(late) == 99


def test_synopsis_wins_where_it_should(spark, sf):
    """Distinct keys under a predicate: mean ratio error of the synopsis is the smallest and near one."""
    from dvq.plans import workloads

    got = {(r["method"], r["B"]): r["m"] for r in workloads.compare(spark, "/root/testdata/sf0.01", workloads.W1).groupBy("method", "B").agg(F.avg("ratio_error").alias("m")).collect()}
    for b in {k[1] for k in got}:
        assert got["synopsis", b] < got["gee", b] and got["synopsis", b] < got["ae", b] and got["synopsis", b] < 1.25


def test_plans(spark, sf):
    df = spark.read.parquet(f"{sf}/lineitem.parquet")
    key = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"]
    syn = build.two_phase(df, "l_partkey", 500, 10, LevelHash.md5_60(1), key)
    text = syn.rows._jdf.queryExecution().executedPlan().toString()
    assert "WindowGroupLimit" in text and "Python" not in text
    per = build.value_counts(df, ["l_partkey"], LevelHash.md5_60(1))._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_partkey:bigint>" in per
    assert metrics.scans(df.select("l_partkey")) == 1


def test_routing(spark, sf):
    df = spark.read.parquet(f"{sf}/lineitem.parquet")
    key = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"]
    c = Catalog(baselines.uniform_sample(df, 500, 1, key), df.count())
    c.register(build.two_phase(df, ["l_partkey", "l_suppkey"], 500, 10, LevelHash.md5_60(1), key))
    assert c.route("l_suppkey", "l_partkey") == "synopsis" and c.route("l_shipdate") == "sample"
    assert c.column_ndv("l_suppkey", "l_partkey") > 0 and len(c.compare()) == 5
    with pytest.raises(KeyError):
        Catalog().route("x")


BIG = 2**60


def with_nulls(spark):
    """Integers above 2^53 beside nulls, decimals, times, arrays and structs: what a detour over floating point would damage."""
    rows = [(i, i % 12, None if i % 3 == 0 else BIG + i) for i in range(400)]
    df = spark.createDataFrame(rows, "rid long, v long, big long")
    return df.withColumns({"dec": F.expr("CAST(big AS DECIMAL(30,3)) + 0.125"), "at": F.expr("timestamp_ntz'2020-01-01 00:00:00' + make_dt_interval(0, 0, 0, rid)"), "list": F.expr("array(big, rid, null)"), "pair": F.struct("big", "rid"), "flag": F.expr("if(rid % 5 = 0, null, rid % 2 = 0)")})


def same_rows(syn_rows, df):
    """Every kept row is a row of the table, in all columns."""
    kept = syn_rows.select(*df.columns)
    return kept.count() > 0 and kept.exceptAll(df).count() == 0


def test_values_stay_exact_beside_nulls(spark):
    df, h = with_nulls(spark), LevelHash.md5_60(5)
    whole = build.two_phase(df, "v", 60, 5, h, ["rid"])
    for k, fan_in, tasks in ((4, 2, 9), (6, 8, None)):
        one = build.one_scan(df.repartition(k), "v", 60, 5, h, ["rid"], fan_in, tasks=tasks)
        assert same_rows(one.rows, df) and sorted(map(str, one.rows.collect())) == sorted(map(str, whole.rows.select(*one.rows.columns).collect()))
    kept = build.reservoir(df, ["v"], 10, ["rid"])
    assert kept.count() == 120 and same_rows(kept, df)
    after = maintain.delete(build.two_phase(df, "v", 1000, 10, h, ["rid"]), df.where("rid % 4 = 1"))
    assert same_rows(after.rows, df.where("rid % 4 <> 1"))
    assert {r["v"]: r["n_rows"] for r in after.counts.collect()} == {r["v"]: r["count"] for r in df.where("rid % 4 <> 1").groupBy("v").count().collect()}
    maintain.release(after)


def test_one_scan_reads_the_files_once(spark, tmp_path):
    with_nulls(spark).write.parquet(str(tmp_path / "t"))
    df = spark.read.parquet(str(tmp_path / "t"))
    syn = build.one_scan(df, "v", 60, 5, LevelHash.md5_60(5), ["rid"], fan_in=2, tasks=8)
    plan = syn.rows._jdf.queryExecution().executedPlan().toString()
    assert plan.count("InMemoryRelation") == 1 and plan.index("InMemoryRelation") < plan.index("FileScan parquet")  # one held table, all scans below it
    assert build.merge_rounds(100_000, 64) == [1563, 25] and build.merge_rounds(3, 64) == [64]


def test_several_targets_equal_their_own_builds(spark):
    df = with_nulls(spark).withColumns({"w": F.expr("rid % 31"), "u": F.expr("IF(rid % 7 = 0, NULL, concat('x', rid % 50))")})
    targets = ["v", "w", "u", ["v", "u"]]
    got = build.multi(df, targets, 240, 3, 9, ["rid"])
    for t in targets:
        own = build.two_phase(df, t, 60, 3, LevelHash.md5_60(9), ["rid"])
        syn = got["+".join([t] if isinstance(t, str) else t)]
        assert syn.meta.cur_level == own.meta.cur_level
        assert sorted(map(str, syn.rows.select("rid", "big", "_slot").collect())) == sorted(map(str, own.rows.select("rid", "big", "_slot").collect()))
        assert sorted(map(str, syn.counts.collect())) == sorted(map(str, own.counts.select(*syn.counts.columns).collect()))


def test_a_lost_writer_leaves_the_old_version(spark, tmp_path):
    path = str(tmp_path / "syn")
    df = with_nulls(spark).select("rid", "v", "big")
    syn = build.two_phase(df, "v", 60, 5, LevelHash.md5_60(5), ["rid"])
    store.save(syn, path)
    (tmp_path / "syn" / "current" / "_1.new").write_text("7")  # written, not renamed
    assert store.load(spark, path).meta.version == syn.meta.version
    assert store.load(spark, path).rows.count() == syn.rows.count()
    assert store.raise_lazy(spark, path, syn.meta.cur_level + 1).meta.cur_level == syn.meta.cur_level + 1
    assert store.load(spark, path).meta.cur_level == syn.meta.cur_level + 1


def test_rescan_trigger_fires(spark):
    df = table(spark, drawn(3, 900, 300))
    syn = build.two_phase(df, "v", 60, 3, LevelHash.md5_60(2), ["rid"])
    assert syn.meta.cur_level > 0 and not maintain.needs_rescan(syn)
    left = maintain.delete(syn, df.where("v % 10 <> 0"))
    assert maintain.needs_rescan(left)
    again = build.two_phase(df.where("v % 10 = 0"), "v", 60, 3, LevelHash.md5_60(2), ["rid"])
    assert again.meta.cur_level < syn.meta.cur_level and not maintain.needs_rescan(again)


def test_one_scan_of_many_batches(spark):
    """A task that reduces its synopsis while rows still come."""
    df, h = table(spark, drawn(11, 30_000, 900)), LevelHash.md5_60(5)
    assert state(build.one_scan(df.coalesce(2), "v", 200, 4, h, ["rid"], 2)) == state(build.two_phase(df, "v", 200, 4, h, ["rid"]))
