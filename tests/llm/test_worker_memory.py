"""What Python workers of an executor keep: how many there are, and what an idle one holds."""

import sys

import pyarrow as pa
from pyspark.sql import functions as F

from dvq.llm import bpe, leaks, lines


class Shared:
    def __init__(self, value):
        self.value = value


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_bpe_holds_no_caches_between_tasks():
    spec = Shared(open(bpe.default_vocabulary(), encoding="utf-8").read())
    batch = pa.RecordBatch.from_arrays([pa.array([1, 2, 3]), pa.array(["Some words here, and <|endoftext|>", None, "others\nthere"])], ["doc_id", "text"])
    step = bpe._encoded(spec, 1, ["doc_id", "text", "ids"])
    first = [b.to_pylist() for b in step(iter([batch, batch]))]
    own = sys.modules["_bpe_of_this_worker"].bpe
    assert not own.young and not own.old and not own.child and not own.pairs and own.held == 0 and len(own.state) == 1
    assert first == [b.to_pylist() for b in step(iter([batch, batch]))] and first[0] == first[1]
    stopped = step(iter([batch, batch]))
    next(stopped)
    stopped.close()
    assert not own.young and len(own.state) == 1


def test_line_dedup_has_one_python_step_in_a_stage(spark):
    line = "A line that is long enough to be counted as one line."
    docs = spark.createDataFrame([(k, f"{line}\nown {k}") for k in range(8)] + [(8, None), (None, line)], "doc_id long, text string")
    out = lines.dedup_lines(docs)
    assert "BroadcastHashJoin" not in plan_of(out)
    got = {r["doc_id"]: r["n_dropped"] for r in out.collect()}
    assert got == {**dict.fromkeys(range(7), 1), 7: 0, 8: 0, None: 1}


def test_search_without_items_runs_no_python_rows(spark):
    docs = spark.range(3).select(F.col("id").alias("doc_id"), F.lit("some words").alias("text"))
    items = spark.range(0).select(F.col("id").alias("item_id"), F.lit("x").alias("text"))
    out = leaks.search(docs, items)
    assert "ExistingRDD" not in plan_of(out)
    assert out.count() == 0 and out.dtypes == [("doc_id", "bigint"), ("th", "bigint"), ("item_id", "bigint"), ("cosine", "double"), ("lcs_share", "double"), ("answer_share", "double"), ("word", "bigint")]
