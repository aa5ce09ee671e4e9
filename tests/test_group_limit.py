"""The cap over seeds drops a hot value's surplus in every task, before the shuffle."""

from dvq.plans import workloads


def test_cap_is_applied_before_the_shuffle(spark, sf):
    w = workloads.W2[3.5]
    got = workloads.kept_rows(w.source(spark, sf), w)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert plan.count("WindowGroupLimit") == 2  # partial and final
    assert got.groupBy("seed", "B", "t", "v").count().where("count > t").count() == 0


def test_hot_values_lose_no_row_of_the_cap(spark):
    """A value of 3,000 of 4,000 rows under a cap of 10: the first by priority, as without a bound."""
    from pyspark.sql import Window, functions as F

    df = spark.range(4000).select("id", F.when(F.col("id") < 3000, 1).otherwise(F.col("id")).alias("v"))
    w = workloads.Workload("hot", lambda *_: df, "", "v", ("id",), sizes=(workloads.Size(rows=4000, cap=10),))
    assert workloads.lines_up(df, w, 10, 4000).count() == 1
    got = {(r["seed"], r["id"]) for r in workloads.kept_rows(df, w).where("v = 1").collect()}
    seeds = df.where("v = 1").withColumn("seed", F.explode(F.array(*[F.lit(s) for s in workloads.SEEDS])))
    pri = F.md5(F.concat(F.lit("row"), F.col("seed").cast("string"), F.lit("|"), F.col("id").cast("string")))
    first = seeds.withColumn("slot", F.row_number().over(Window.partitionBy("seed").orderBy(pri, "id"))).where("slot <= 10")
    assert got == {(r["seed"], r["id"]) for r in first.collect()}


def test_hot_values_of_repeated_keys_fill_the_cap(spark):
    """3,000 rows under two keys share two priorities: none may be below the bound, and the cap is filled all the same."""
    from pyspark.sql import functions as F

    df = spark.range(3000).select((F.col("id") % 2).alias("id"), F.lit(1).alias("v"))
    w = workloads.Workload("clumps", lambda *_: df, "", "v", ("id",), sizes=(workloads.Size(rows=3000, cap=10),))
    assert workloads.lines_up(df, w, 10, 3000).count() == 1
    assert {r["count"] for r in workloads.kept_rows(df, w).groupBy("seed").count().collect()} == {10}
