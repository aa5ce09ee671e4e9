"""Report means do not depend on the order of the rows, and are rounded once."""

import math

import pytest
from pyspark.sql import functions as F

from dvq.operators import reports
from dvq.plans import methods


def test_sum_in_any_order(spark):
    values = [0.1, 1e9, 0.2, -1e9, 0.3, 60.15] * 50
    sums = set()
    for rows in (values, values[::-1], sorted(values)):
        df = spark.createDataFrame([(x,) for x in rows], "x double").coalesce(1)
        sums.add(df.select(reports.exact_sum(df["x"])).first()[0])
    assert sums == {math.fsum(values)}
    none = spark.createDataFrame([(None,)], "x double")
    assert none.select(reports.exact_mean(none["x"])).first()[0] is None
    huge = spark.createDataFrame([(float("inf"),), (1.0,)], "x double")
    assert huge.select(reports.exact_sum(huge["x"])).first()[0] == float("inf")


@pytest.mark.parametrize("parts", [3, 8])
def test_mean_beside_a_half(spark, parts):
    """On sf0.01 the mean of what was bought is 60.15435 less 6e-16: which side of the half it falls on is the order of adding, unless the sum is exact."""
    syn = methods._session_syn(spark, "/root/testdata/sf0.01")
    bought = [r[0] for r in syn.rows.where("event_type = 'purchase'").select("value").collect()]
    n = syn.rows.where("event_type = 'purchase'").select("session").distinct().count()
    rows = syn.rows.repartition(parts, F.rand(parts))
    got = {r["field"]: r["value"] for r in reports.fields(reports.per_session(rows), syn.scale).collect()}
    assert got["mean_bought"] == math.fsum(bought) / n
    assert {r["field"]: r["value"] for r in methods.QUERIES["report_sessions_syn"](spark, "/root/testdata/sf0.01").collect()}["mean_bought"] == 60.1543
