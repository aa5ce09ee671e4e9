"""What streams append goes to files, and a feed is read in the order of its times."""

import pytest
from pyspark.sql import functions as F

from dvq.plans import surface


@pytest.mark.parametrize("name", ["op_session_close", "op_stream_dedup", "op_stream_static_join"])
def test_appended_rows_are_in_files(spark, sf, name):
    got = surface.QUERIES[name](spark, sf)
    assert got.inputFiles()  # rows held by the driver have none
    assert got.count() > 0
    assert spark.conf.get("spark.sql.streaming.stateStore.providerClass") != surface.STATE["spark.sql.streaming.stateStore.providerClass"]


def test_feed_is_in_order_of_time(spark, sf):
    path, schema = surface._feed(spark, sf, 3)
    files = spark.read.schema(schema).parquet(path).groupBy(F.col("_metadata.file_modification_time").alias("at")).agg(F.min("ts").alias("lo"), F.max("ts").alias("hi")).orderBy("at").collect()
    assert len(files) == 3
    assert all(a["hi"] <= b["lo"] for a, b in zip(files, files[1:]))
