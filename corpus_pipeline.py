"""The corpus pipeline: five stages, each over all that the one before kept."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, functions as F

from dvq.llm import bpe, kit, leaks, lines, near, toxicity

#: SQL cannot express learned scores or retrieval; tests hold the stages against brute force.
ORACLE_SQL = None
#: Rejected at and above this score.
TOXIC = 0.7
#: Documents of this Jaccard similarity of word shingles and above are near copies.
NEAR = 0.8


def _like(out: DataFrame, docs: DataFrame) -> DataFrame:
    return out.select(*docs.columns)


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents under the toxicity threshold; learned from the labels but for the held-out third."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False))
    model = toxicity.fit(docs, labels, "toxic", ~held)
    scored = toxicity.score(docs, model)
    return _like(scored.where(F.col(scored.columns[-1]) < TOXIC), docs)


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with lines cut that five or more hold; n_chars follows the text."""
    out = lines.dedup_lines(docs)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col(out.columns[-1]) > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return _like(out, docs)


def drop_near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group."""
    return _like(near.dedup(docs, threshold=NEAR), docs)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without benchmark items."""
    return _like(leaks.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet")), docs)


def tokenise(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with their token ids."""
    out = bpe.encode(docs, bpe.default_vocabulary())
    return out.withColumn("n_tokens", F.size(out.columns[-1]).cast("long"))


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_lines),
    ("near_dedup", drop_near),
    ("decontamination", drop_leaks),
    ("bpe", tokenise),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written to the shared folder and read again.

    What a stage kept for itself, and its input, goes once its output is written;
    the last stage's table stays, as the result reads it.
    """
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    where = f"{kit.shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    before = None
    for name, stage in STAGES:
        since = kit.made()
        out = stage(spark, docs, sf_dir)
        out.write.parquet(f"{where}/{name}")
        docs = spark.read.schema(out.schema).parquet(f"{where}/{name}")
        kit.sweep(spark, since)
        if before:
            kit.delete(spark, before)
        before = f"{where}/{name}"
    return docs
