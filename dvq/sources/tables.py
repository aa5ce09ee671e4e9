"""Tables and files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def round_trip(df: DataFrame, path: str, kind: str) -> DataFrame:
    """df through a file format, read with its schema: csv, json, orc, parquet or text (one string column)."""
    spark = df.sparkSession
    writer = df.write.mode("overwrite")
    if kind == "csv":
        writer.option("header", True).option("escape", '"').csv(path)
        return spark.read.schema(df.schema).option("header", True).option("escape", '"').csv(path)
    getattr(writer, kind)(path)
    return spark.read.text(path) if kind == "text" else getattr(spark.read.schema(df.schema), kind)(path)


def in_order(spark: SparkSession, path: str) -> None:
    """Gives the files of a folder times in the order of their names: a file stream reads by time, and tasks end in any order."""
    root = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = root.getFileSystem(spark._jsc.hadoopConfiguration())
    found = sorted((s.getPath().getName(), s.getModificationTime()) for s in fs.listStatus(root) if s.getPath().getName().startswith("part-"))
    last = max((t for _, t in found), default=0)
    for i, (name, _) in enumerate(found):
        fs.setTimes(spark._jvm.org.apache.hadoop.fs.Path(root, name), last - 2000 * (len(found) - 1 - i), -1)


def file_stream(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
