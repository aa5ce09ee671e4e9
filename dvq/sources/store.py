"""Stored synopses: a folder for each version, rows by level, and a pointer to the current version.

Raising a level only changes the meta data; readers prune the folders of lower
levels, and ``vacuum`` deletes them later.  Pointer and meta data are numbered
files, of which the last one counts.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..operators.synopsis import DistinctSynopsis, Meta

HOT_LEVELS = 12  # folders above the current level that get their own; higher levels share one


def _fs(spark: SparkSession, path: str):
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()), p


def _put(spark: SparkSession, path: str, text: str) -> None:
    """The next numbered file of a folder, written beside and renamed: the one with the largest number counts.

    Nothing is deleted before, so a reader finds the old or the new text at
    every moment, and so it does after a writer that was lost.
    """
    fs, p = _fs(spark, path)
    number = max(_numbers(spark, path), default=-1) + 1
    make = spark._jvm.org.apache.hadoop.fs.Path
    fs.mkdirs(p)
    out = fs.create(make(f"{path}/_{number}.new"), True)
    out.write(bytearray(text.encode()))
    out.close()
    if not fs.rename(make(f"{path}/_{number}.new"), make(f"{path}/{number:012d}")):
        raise OSError(f"could not write the next {path}: is there another writer?")


def _numbers(spark: SparkSession, path: str) -> list[int]:
    fs, p = _fs(spark, path)
    return [int(s.getPath().getName()) for s in fs.listStatus(p) if s.getPath().getName().isdigit()] if fs.exists(p) else []


def _get(spark: SparkSession, path: str) -> str:
    return "\n".join(r[0] for r in spark.read.text(f"{path}/{max(_numbers(spark, path)):012d}").collect())


def save(syn: DistinctSynopsis, path: str) -> DistinctSynopsis:
    """Writes a new version and points to it; one writer at a time."""
    spark = syn.rows.sparkSession
    where = f"{path}/v{syn.meta.version}"
    folder = F.least(F.col("_lvl"), F.lit(syn.meta.cur_level + HOT_LEVELS)).alias("_folder")
    for name, df in (("rows", syn.rows), ("counts", syn.counts)):
        df.select("*", folder).repartition("_folder").write.mode("overwrite").partitionBy("_folder").parquet(f"{where}/{name}")
    # An empty table has no files to tell its columns.
    schemas = {n: d.schema.jsonValue() for n, d in (("rows", syn.rows), ("counts", syn.counts))}
    meta = syn.meta.with_(more=syn.meta.more | {"schemas": schemas})
    _put(spark, f"{where}/meta.json", meta.to_json())
    _put(spark, f"{path}/current", str(syn.meta.version))
    return load(spark, path)


def load(spark: SparkSession, path: str, version: int | None = None) -> DistinctSynopsis:
    from pyspark.sql.types import IntegerType, StructField, StructType

    version = int(_get(spark, f"{path}/current")) if version is None else version
    where = f"{path}/v{version}"
    meta = Meta.from_json(_get(spark, f"{where}/meta.json"))
    out = []
    for name in ("rows", "counts"):
        schema = StructType.fromJson(meta.more["schemas"][name])
        df = spark.read.schema(StructType([*schema.fields, StructField("_folder", IntegerType())])).parquet(f"{where}/{name}")
        # The folder prunes files, the level within the shared folder decides.
        low = min(meta.cur_level, _top_folder(meta))
        out.append(df.where(F.col("_folder") >= low).where(F.col("_lvl") >= meta.cur_level).drop("_folder"))
    return DistinctSynopsis(out[0], out[1], meta)


def _top_folder(meta: Meta) -> int:
    return meta.more.get("first_level", meta.cur_level) + HOT_LEVELS


def raise_lazy(spark: SparkSession, path: str, level: int) -> DistinctSynopsis:
    """A higher level at once, without touching a data file."""
    version = int(_get(spark, f"{path}/current"))
    where = f"{path}/v{version}/meta.json"
    meta = Meta.from_json(_get(spark, where))
    more = meta.more | {"first_level": meta.more.get("first_level", meta.cur_level)}
    _put(spark, where, meta.with_(cur_level=max(level, meta.cur_level), more=more).to_json())
    return load(spark, path)


def vacuum(spark: SparkSession, path: str) -> int:
    """Deletes folders below the current level and old versions; the number of folders that went."""
    version = int(_get(spark, f"{path}/current"))
    meta = Meta.from_json(_get(spark, f"{path}/v{version}/meta.json"))
    fs, p = _fs(spark, path)
    gone = 0
    for s in fs.listStatus(p):
        name = s.getPath().getName()
        if name.startswith("v") and name != f"v{version}":
            gone += fs.delete(s.getPath(), True)
    for table in ("rows", "counts"):
        for s in fs.listStatus(spark._jvm.org.apache.hadoop.fs.Path(f"{path}/v{version}/{table}")):
            name = s.getPath().getName()
            if name.startswith("_folder=") and int(name.split("=")[1]) < min(meta.cur_level, _top_folder(meta)):
                gone += fs.delete(s.getPath(), True)
    return gone


def snapshot(df: DataFrame, path: str) -> DataFrame:
    """df written and read again."""
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
