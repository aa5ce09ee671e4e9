"""Every registered query of the engine against its SQL, on the smallest tables."""

import pytest

from dvq import registry
from tests.compare import difference, duck

FULL = {n for n in registry.queries() if "_full_" in n}  # up to a million generated rows each; one of them runs
SLOW = {"cmp_w2_z0.5", "cmp_w2_z1.5", "cmp_w2_z2.5", "cmp_w2_z3.5", "cmp_w2_z2", "cmp_w2_z3", "cmp_w4_40000"}
QUERIES, SQL = registry.queries(), registry.oracle_sql()


@pytest.fixture(scope="module")
def con(sf):
    return duck(sf)


@pytest.mark.parametrize("name", sorted(set(SQL) - SLOW))
def test_equals_sql(spark, sf, con, name):
    assert difference(QUERIES[name](spark, sf), SQL[name], con) == []


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL) - FULL | {"cmp_w4_full_100000"}))
def test_runs(spark, sf, name):
    assert len(QUERIES[name](spark, sf).collect()) > 0


def test_streams_equal_batch(spark, sf):
    for name in ("op_stream_insert", "op_stream_panes"):
        rows = {r["way"]: r.asDict() for r in QUERIES[name](spark, sf).collect()}
        one, two = (rows.pop(k) for k in list(rows))
        assert {k: v for k, v in one.items() if k != "way"} == {k: v for k, v in two.items() if k != "way"}


def test_registry_is_consistent():
    assert set(SQL) <= set(QUERIES)
    assert "est_w1" in QUERIES
