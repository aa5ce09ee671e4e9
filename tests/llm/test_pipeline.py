"""The pipeline on a small folder of tables: stage by stage against brute force."""

import os

import pytest
from pyspark.sql import functions as F

pipeline = pytest.importorskip("corpus_pipeline")
from dvq.llm import leaks  # noqa: E402
from tests.llm.test_near_threshold import brute  # noqa: E402


@pytest.fixture(scope="module")
def stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    out = [docs]
    for _, stage in pipeline.STAGES:
        docs = stage(spark, docs, sf).persist()
        out.append(docs)
    return out


def test_stages(spark, sf, stages):
    docs, calm, cut, single, clean, tokens = stages
    for x in (calm, cut, single, clean):
        assert x.columns == docs.columns
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    gone = docs.join(calm, "doc_id", "left_anti").join(labels, "doc_id")
    assert gone.where("toxic = 0").count() <= 2
    assert cut.count() == calm.count()
    groups = brute([(r["doc_id"], r["text"]) for r in cut.collect()], 0.8)
    assert {r["doc_id"] for r in single.collect()} == {i for i, c in groups.items() if i == c}
    bad = {r["doc_id"] for r in leaks.search(single, spark.read.parquet(f"{sf}/benchmark.parquet")).collect()}
    assert {r["doc_id"] for r in clean.collect()} == {r["doc_id"] for r in single.collect()} - bad
    assert tokens.count() == clean.count() and tokens.where("n_tokens = 0 AND text IS NOT NULL AND trim(text) <> ''").count() == 0


def test_run(spark, sf, stages):
    got = pipeline.run(spark, sf)
    assert {r["doc_id"] for r in got.select("doc_id").collect()} == {r["doc_id"] for r in stages[-1].select("doc_id").collect()}
    assert [n for n, _ in pipeline.STAGES] == ["toxicity", "line_dedup", "near_dedup", "decontamination", "bpe"]
    assert got.where(F.size("token_ids") != F.col("n_tokens")).count() == 0
    assert os.path.exists(os.path.join(os.path.dirname(pipeline.__file__), "__spark_entry__.py"))


ODD = [None, "", " \n\t", "one", "you idiot", "ÄÖ é 你好 😀\x0by", "a\x00b", "A" * 5000, "word " * 200_000, "A line that is long enough to be counted as one line.\nown"]
TAKEN = ["id", "h", "th", "root", "node", "key", "n", "n_lines", "n_dropped", "_drop", "toxicity_score", "token_ids", "set", "pool", "_gone", "_bad"]


def odd_documents(spark, sf, texts, ids):
    """Rows of documents' columns, all but id and text null, with extra columns of names that the stages use themselves."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = spark.createDataFrame(list(zip(ids, texts)), "doc_id long, text string")
    cols = [F.col(f.name) if f.name in ("doc_id", "text") else F.lit(None).cast(f.dataType).alias(f.name) for f in docs.schema]
    cols = [c.cast(docs.schema["doc_id"].dataType).alias("doc_id") if f.name == "doc_id" else c for c, f in zip(cols, docs.schema)]
    return rows.select(*cols, *[F.lit("taken").alias(c) for c in TAKEN])


def test_stages_on_odd_rows(spark, sf):
    """Nulls, empty and long texts, repeated rows, a null id, clashing names: no stage fails, and clean rows stay."""
    item = spark.read.parquet(f"{sf}/benchmark.parquet").first()["text"]
    near = [f"w{k}" for k in range(200)]
    texts = [*ODD, *ODD[3:5], "one", " ".join(near), " ".join([*near[:-1], "other"]), f"before it {item} after it", None]
    ids = [*range(1000, 1000 + len(ODD)), 1003, 1004, None, 2000, 2001, 3000, None]
    docs = odd_documents(spark, sf, texts, ids)
    for name, stage in pipeline.STAGES:
        before, docs = docs, stage(spark, docs, sf).persist()
        rows = docs.collect()
        kept = [r["doc_id"] for r in rows]
        if name != "bpe":
            assert docs.columns == before.columns, name
            assert all(r[c] == "taken" for r in rows for c in TAKEN), name
        for k in (1000, 1001, 1002, 1005, 1006, 1007, 1008, 1009, 2000):
            assert kept.count(k) == 1, (name, k)
        assert kept.count(1003) == 2 and kept.count(None) == 2, name
        if name == "toxicity":
            assert kept.count(2001) == kept.count(3000) == 1
        if name == "near_dedup":
            assert 2001 not in kept and 3000 in kept
    assert 3000 not in kept
    tokens = {r["doc_id"]: r["n_tokens"] for r in rows}
    assert tokens[1000] == tokens[1001] == 0 and tokens[1008] > 0


def test_stages_on_an_empty_table(spark, sf):
    docs = odd_documents(spark, sf, ["one"], [1]).limit(0)
    for name, stage in pipeline.STAGES:
        docs = stage(spark, docs, sf)
        assert docs.count() == 0, name
