"""The linear hash beyond its 2^bits codes: as its SQL, by the code's rest."""

import duckdb
import pytest

from dvq.functions.hashing import LevelHash


def test_codes_above_the_domain_equal_sql(spark):
    h = LevelHash.linear(5, 1)
    codes = [0, 1, 31, 32, 33, 64 + 7, 900_000, 1 << 50]
    df = spark.createDataFrame([(c,) for c in codes], "v long")
    got = {r[0]: (r[1], r[2]) for r in df.select("v", h.bucket(df, ["v"]), h.level(h.bucket(df, ["v"]))).collect()}
    bucket = h.duck_bucket(["v"])
    want = duckdb.sql(f"SELECT v, {bucket} AS b, {h.duck_level(bucket)} FROM (SELECT unnest({codes})::BIGINT AS v)").fetchall()
    assert got == {v: (b, level) for v, b, level in want}
    assert got[33] == got[1]


def test_negative_codes_are_refused(spark):
    df = spark.createDataFrame([(-1,)], "v long")
    with pytest.raises(Exception):
        df.select(LevelHash.linear(5, 1).bucket(df, ["v"])).collect()
