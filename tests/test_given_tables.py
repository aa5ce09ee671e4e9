"""Queries that made their data up read given tables."""

import pytest

from dvq.plans import methods, surface, workloads


@pytest.mark.parametrize("n", [10_000, 20_000, 40_000])
def test_w4_repeats_orders(spark, sf, n):
    got = workloads.W4[n].source(spark, sf)
    assert [f.rsplit("/", 1)[-1] for f in got.inputFiles()] == ["orders.parquet"]
    assert got.count() == n // 10_000 * spark.read.parquet(f"{sf}/orders.parquet").count()


def test_grid_is_read(spark, sf):
    got = surface.QUERIES["op_grid_cross"](spark, sf)
    assert {f.rsplit("/", 1)[-1] for f in got.inputFiles()} == {"lineitem.parquet", "orders.parquet"}


def test_caps_follow_the_table(spark, sf):
    rows = {(r["pred"], r["B"]): r["q"] for r in methods.QUERIES["params_cap"](spark, sf).collect()}
    lines = spark.read.parquet(f"{sf}/lineitem.parquet")
    share = lines.where("l_quantity <= 5").count() / lines.count()
    assert {q for (p, _), q in rows.items() if p == "q5"} == {share}
