"""Vectorised text kernels and small Spark helpers that the operators share.

The kernels work on Arrow string buffers: a batch of texts is one byte array
plus offsets, and lines, words, n-grams and their 64-bit fingerprints come out
as numpy arrays without a Python loop over characters.
"""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

CHUNK_BYTES = 1 << 20  # text handled at once by a kernel; bounds a worker's memory
_BASE = np.uint64(0x9E3779B97F4A7C55)
_WRAP = (1 << 64) - 1
_INV = np.uint64(pow(int(_BASE), -1, 1 << 64))


def mix(x: np.ndarray) -> np.ndarray:
    """Finalise 64-bit values so that all bits are usable."""
    x = np.asarray(x, dtype=np.uint64)
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


BYTE_CODE = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03))


class Powers:
    """Powers of the fingerprint base and of its inverse, grown on demand."""

    def __init__(self) -> None:
        self.up = np.ones(1, np.uint64)
        self.down = np.ones(1, np.uint64)

    def reach(self, n: int) -> None:
        if len(self.up) <= n:
            size = max(n + 1, 2 * len(self.up))
            with np.errstate(over="ignore"):
                for name, base in (("up", _BASE), ("down", _INV)):
                    a = np.full(size, base, np.uint64)
                    a[0] = 1
                    setattr(self, name, np.multiply.accumulate(a))


class Spans:
    """Fingerprints of any substrings of one byte buffer."""

    def __init__(self, buf: np.ndarray, powers: Powers) -> None:
        n = len(buf)
        powers.reach(n + 1)
        self.powers = powers
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum(BYTE_CODE[buf] * powers.up[:n], out=self.sums[1:])

    def prints(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.sums[end] - self.sums[start]) * self.powers.down[start] + (end - start).astype(np.uint64))


def lowered(buf: np.ndarray) -> np.ndarray:
    """A-Z to a-z, byte by byte."""
    return buf + ((buf >= 65) & (buf <= 90)).astype(np.uint8) * np.uint8(32)


def blank(buf: np.ndarray) -> np.ndarray:
    """True at the six blanks: space and 0x09 to 0x0D."""
    return (buf == 32) | ((buf >= 9) & (buf <= 13))


def string_parts(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Byte buffer and offsets of a string or binary column; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null(b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "")
    big = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    if not big and not (pa.types.is_string(column.type) or pa.types.is_binary(column.type)):
        column, big = column.cast(pa.large_binary()), True
    _, off, data = column.buffers()
    offs = np.frombuffer(off, np.int64 if big else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64) if off is not None and len(column) else np.zeros(1, np.int64)
    buf = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return buf[offs[0] : offs[-1]], offs - offs[0]


def chunks(column: pa.Array, limit: int = CHUNK_BYTES):
    """(first row, last row + 1, bytes, offsets) of runs of whole texts."""
    buf, offs = string_parts(column)
    n, lo = len(offs) - 1, 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offs, offs[lo] + limit, "right")) - 1)
        hi = min(hi, n)
        yield lo, hi, buf[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo]
        lo = hi


def words(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and owner (text number) of each blank-separated word."""
    solid = ~blank(buf)
    edge = np.zeros(len(buf) + 1, bool)
    edge[offs] = True
    before = np.concatenate(([False], solid[:-1])) if len(buf) else solid
    start = np.flatnonzero(solid & (~before | edge[:-1]))
    after = np.concatenate((solid[1:], [False])) if len(buf) else solid
    end = np.flatnonzero(solid & (~after | edge[1:])) + 1
    return start, end, np.searchsorted(offs, start, "right") - 1


def lines(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and owner of each line; every text has one line at least."""
    breaks = np.flatnonzero(buf == 10)
    owner = np.searchsorted(offs, breaks, "right") - 1
    n = len(offs) - 1
    start = np.concatenate((offs[:-1], breaks + 1))
    own = np.concatenate((np.arange(n), owner))
    order = np.lexsort((start, own))
    start, own = start[order], own[order]
    end = np.concatenate((start[1:] - 1, [0]))
    last = np.concatenate((own[1:] != own[:-1], [True]))
    end[last] = offs[1:][own[last]]
    return start, end, own


def texts_of(buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> list[str]:
    raw = buf.tobytes()
    return [raw[a:b].decode("utf-8", "replace") for a, b in zip(start.tolist(), end.tolist())]


def give_back() -> None:
    """Returns what this process freed to the system; a worker that waits for its next task else keeps it."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # of glibc
    if trim is not None:
        trim(0)


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors see: spark.checkpoint.dir, or the context's checkpoint folder.

    A machine-local temporary folder is made only where neither is set and the
    executors run in this very machine (a local master); on a cluster their
    files would be lost to each other, so that is an error.
    """
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        sc = spark.sparkContext
        have = sc._jsc.sc().getCheckpointDir()
        if have.isEmpty():
            if not sc.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            sc.setCheckpointDir(tempfile.mkdtemp(prefix="dvq-checkpoint-"))
            have = sc._jsc.sc().getCheckpointDir()
        found = have.get()
    return found.rstrip("/")


_made: list[str] = []  # tables that were stored and not deleted yet


def stored(df: DataFrame, name: str) -> DataFrame:
    """df as a table in the shared folder: cuts the lineage and outlives executors. ``sweep`` deletes it."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    _made.append(path)
    return spark.read.schema(df.schema).parquet(path)


def made() -> int:
    """How many stored tables there are; a mark for ``sweep``."""
    return len(_made)


def delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def sweep(spark: SparkSession, since: int = 0, keep: int = 0) -> None:
    """Deletes the tables stored since a mark, but for the last keep ones: once what was computed from them is itself stored."""
    gone = _made[since : len(_made) - keep]
    _made[since : len(_made) - keep] = []
    for path in gone:
        delete(spark, path)


HOT_KEYS = 10_000


def hot_join(left: DataFrame, right: DataFrame, key: str, weight: str, spread: list[str]) -> DataFrame:
    """left join right, where right has one row a key and the number of left's rows with it.

    Keys that hold over 1 / HOT_KEYS of all weight (HOT_KEYS keys at most) are
    joined by broadcast and their rows are dealt by ``spread``; the other keys
    shuffle.  No task gets more than its share, whatever the key.
    """
    total = right.agg(F.sum(weight)).first()[0] or 0
    bound = max(1000, total // HOT_KEYS)
    rest = [c for c in right.columns if c != key]
    hot = right.where(F.col(weight) > bound).select(F.col(key).alias("_hot_key"), *[F.col(c).alias(f"_hot_{c}") for c in rest])
    out = left.join(F.broadcast(hot), F.col(key) == F.col("_hot_key"), "left")
    kind = dict(left.dtypes)[key]
    apart = F.xxhash64(F.lit("apart"), *spread)
    if kind in ("string", "binary"):
        apart = F.concat(F.lit("\x00"), apart.cast("string")).cast(kind)
    is_hot = F.col("_hot_key").isNotNull()
    out = out.withColumn("_cold_key", F.when(is_hot, apart).otherwise(F.col(key)))
    cold = right.where(F.col(weight) <= bound).select(F.col(key).alias("_right_key"), *rest)
    out = out.join(cold, F.col("_cold_key") == F.col("_right_key"), "left")
    return out.select(*left.columns, *[F.when(is_hot, F.col(f"_hot_{c}")).otherwise(F.col(c)).alias(c) for c in rest])


def spark_hash(*columns: np.ndarray) -> np.ndarray:
    """Spark's xxhash64 of BIGINT columns, so that both sides of a filter name rows alike."""
    u = np.uint64
    p1, p2, p3, p4, p5 = u(0x9E3779B185EBCA87), u(0xC2B2AE3D27D4EB4F), u(0x165667B19E3779F9), u(0x85EBCA77C2B2AE63), u(0x27D4EB2F165667C5)
    turn = lambda x, k: (x << u(k)) | (x >> u(64 - k))
    h = np.full(len(columns[0]), 42, np.uint64)
    with np.errstate(over="ignore"):
        for c in columns:
            h = h + p5 + u(8)
            h = turn(h ^ (turn(c.astype(np.int64).view(np.uint64) * p2, 31) * p1), 27) * p1 + p4
            h = (h ^ (h >> u(33))) * p2
            h = (h ^ (h >> u(29))) * p3
            h = h ^ (h >> u(32))
    return h


def taken_name(df: DataFrame, *names: str) -> list[str]:
    """The names, each with underscores in front until no column of df has it."""
    have, out = {c.lower() for c in df.columns}, []
    for n in names:
        while n.lower() in have:
            n = f"_{n}"
        have.add(n.lower())
        out.append(n)
    return out


PROBES = 4


def probe(h: np.ndarray, n_bits: int) -> np.ndarray:
    """PROBES bit numbers of each fingerprint, a row for each probe; its upper 12 bits name a segment and play no part."""
    h = h.astype(np.uint64) & np.uint64((1 << 52) - 1)
    step = mix(h) | np.uint64(1)
    with np.errstate(over="ignore"):
        return np.stack([((h + np.uint64(k) * step) ^ (h >> np.uint64(29))) & np.uint64(n_bits - 1) for k in range(PROBES)]).astype(np.int64)


def segments_of(bits: int) -> int:
    """Segments of a filter: so many tasks can build it, each its own part."""
    return max(1, min(4096, bits >> 14))


def segment(h: np.ndarray, segments: int) -> np.ndarray:
    return ((h >> np.uint64(52)) & np.uint64(segments - 1)).astype(np.int64)


def filter_bits_for(rows: int, least: int = 1 << 26, most: int = 1 << 30) -> int:
    """A power of two of about 64 bits for each row; most bounds what is broadcast."""
    return max(least, min(most, 1 << max(1, 64 * rows).bit_length()))


class BitFilter:
    """A Bloom filter of bits bits, a power of two, in segments by the upper bits of the fingerprint."""

    def __init__(self, parts: dict[int, bytes], bits: int) -> None:
        self.bits, self.segments = bits, segments_of(bits)
        each = bits // self.segments // 8
        self.data = b"".join(parts.get(s, bytes(each)) for s in range(self.segments))

    @staticmethod
    def of(prints: DataFrame, bits: int) -> "BitFilter":
        """Of a one-column table of 64-bit fingerprints; bits / 8 bytes reach the driver at most."""
        segments = segments_of(bits)
        each = bits // segments

        def row(s, own):
            return pa.RecordBatch.from_arrays([pa.array([s], pa.int32()), pa.array([np.packbits(own).tobytes()], pa.binary())], ["seg", "bits"])

        def run(batches):
            at, own = -1, None
            for b in batches:
                h = b.column(0).to_numpy().view(np.uint64)
                seg = segment(h, segments)
                for s in np.unique(seg).tolist():  # sorted: one segment is open at a time
                    if s != at:
                        if own is not None:
                            yield row(at, own)
                        at, own = s, np.zeros(each, bool)
                    own[probe(h[seg == s], each)] = True
            if own is not None:
                yield row(at, own)

        seg = F.shiftrightunsigned(F.col(prints.columns[0]), 52).bitwiseAND(F.lit(segments - 1))
        rows = prints.repartition(seg).sortWithinPartitions(seg).mapInArrow(run, "seg int, bits binary").collect()
        return BitFilter({r["seg"]: bytes(r["bits"]) for r in rows}, bits)

    def hits(self, h: np.ndarray) -> np.ndarray:
        """True where the fingerprint may be in the set; never False for one that is."""
        each = self.bits // self.segments
        at = probe(h, each) + segment(h, self.segments) * each
        data = np.frombuffer(self.data, np.uint8)
        return ((data[at >> 3] >> (7 - (at & 7)).astype(np.uint8)) & 1).all(axis=0)


def groups(batches, n_keys: int):
    """Tables of all rows of one key (the first columns), from batches that are sorted by it."""
    held: list[pa.RecordBatch] = []

    def key(b, i):
        return tuple(b.column(k)[i].as_py() for k in range(n_keys))

    for b in batches:
        if not b.num_rows:
            continue
        change = np.zeros(b.num_rows, bool)
        for k in range(n_keys):
            c = b.column(k).to_numpy(zero_copy_only=False)
            change[1:] |= c[1:] != c[:-1]
        at = [0, *np.flatnonzero(change).tolist(), b.num_rows]
        if held and key(held[-1], held[-1].num_rows - 1) != key(b, 0):
            yield pa.Table.from_batches(held)
            held = []
        for i, j in zip(at[:-1], at[1:]):
            if i:
                yield pa.Table.from_batches(held)
                held = []
            held.append(b.slice(i, j - i))
    if held:
        yield pa.Table.from_batches(held)


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, root): the smallest node that each node of an edge reaches; by alternating stars."""
    now = stored(edges.where(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct(), "edges")
    mark = lambda e: tuple(e.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first())
    seen = mark(now)
    while seen[0]:
        since = made() - 1  # from the edges of this round on
        both = now.union(now.select("v", "u")).toDF("u", "v")
        least = both.groupBy("u").agg(F.least("u", F.min("v")).alias("m"), F.count(F.lit(1)).alias("n"))
        large = hot_join(both, stored(least, "least"), "u", "n", ["v"]).where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        large = stored(large, "large")
        least = stored(large.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("n")), "least")
        small = hot_join(large, least, "u", "n", ["v"]).select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").where("u != v").distinct()
        now = stored(small, "edges")
        last, seen = seen, mark(now)
        sweep(edges.sparkSession, since, 1)
        if last == seen:
            break
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
