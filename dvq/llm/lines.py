"""Line deduplication with two Bloom filters.

A line's key is the line without blanks at both ends and with A-Z in lower
case.  A first scan sends only the 64-bit fingerprints of long keys, one for
each document, to the owner of their hash range.  An owner keeps two Bloom
filters, once-seen and twice-seen: a fingerprint that the first already has
enters the second.  The twice-seen filters are the outcome; their bits follow
the number of rows up to 2^30, so what is broadcast has a bound (beyond it, more
lines are suspected and confirmed; none is missed).  A second scan shuffles only
suspected lines: exact counts of documents by key text, and the one document
that keeps the line.  A document that loses no line is not shuffled.

Cases: a null or empty text is one empty line; a null id sorts before all ids;
rows with one id count as one document; of tied documents the largest id keeps
the line, in all of its rows; lines that occur often in one document only are no
repeats across documents; very long texts and lines are handled whole; an empty
table gives an empty result; extra columns stay.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F, types as T

from . import kit

TOLD = 200_000  # frequent fingerprints that a task remembers to have sent


def _long_keys(buf, offs, min_chars: int):
    """Start, end, owner, fingerprint of lines whose key has min_chars code points; also the lowered bytes."""
    start, end, own = kit.lines(buf, offs)
    solid = np.flatnonzero(~kit.blank(buf))
    if not len(solid):
        z = np.zeros(0, np.int64)
        return z, z, z, np.zeros(0, np.uint64), buf
    lo, hi = np.searchsorted(solid, start), np.searchsorted(solid, end)
    some = hi > lo
    first, last = solid[lo[some]], solid[hi[some] - 1] + 1
    own = own[some]
    points = np.concatenate(([0], np.cumsum((buf & 0xC0) != 0x80)))
    keep = points[last] - points[first] >= min_chars
    first, last, own = first[keep], last[keep], own[keep]
    low = kit.lowered(buf)
    return first, last, own, kit.Spans(low, kit.Powers()).prints(first, last), low


def _fingerprints(min_chars: int, segments: int):
    def run(batches):
        told: set[int] = set()
        for b in batches:
            for _, _, buf, offs in kit.chunks(b.column(0)):
                _, _, own, h, _ = _long_keys(buf, offs, min_chars)
                if not len(h):
                    continue
                one = np.unique(np.stack([h, own.astype(np.uint64)]), axis=1)[0]
                # A frequent line leaves a task once, with the count that matters: two or more.
                h, n = np.unique(one, return_counts=True)
                many = n > 1
                if many.any():
                    often = h[many].tolist()
                    known = [x in told for x in often]
                    if len(told) < TOLD:
                        told.update(often)
                    drop = np.zeros(len(h), bool)
                    drop[many] = known
                    h, n = h[~drop], n[~drop]
                yield pa.RecordBatch.from_arrays([pa.array(kit.segment(h, segments).astype(np.int32)), pa.array(h.view(np.int64)), pa.array(np.minimum(n, 2).astype(np.int32))], ["seg", "h", "n"])

    return run


def _twice_filters(n_bits: int):
    """Two filters for each segment, fed in stream order; rows come sorted by segment, so one pair is open at a time."""

    def row(s, t):
        return pa.RecordBatch.from_arrays([pa.array([s], pa.int32()), pa.array([np.packbits(t).tobytes()], pa.binary())], ["seg", "bits"])

    def run(batches):
        at, o, t = -1, None, None
        for b in batches:
            seg, h, many = b.column(0).to_numpy(), b.column(1).to_numpy().view(np.uint64), b.column(2).to_numpy() > 1
            for s in np.unique(seg).tolist():
                if s != at:
                    if t is not None and t.any():
                        yield row(at, t)
                    at, o, t = s, np.zeros(n_bits, bool), np.zeros(n_bits, bool)
                mine = seg == s
                own, back, n = np.unique(h[mine], return_inverse=True, return_counts=True)
                bits = kit.probe(own, n_bits)
                again = o[bits].all(axis=0) | (n > 1)
                again[back[many[mine]]] = True
                t[bits[:, again]] = True
                o[bits] = True
        if t is not None and t.any():
            yield row(at, t)

    return run


def twice_seen(docs: DataFrame, text_col: str, min_chars: int, filter_bits: int) -> kit.BitFilter:
    """The twice-seen filter; filter_bits / 8 bytes."""
    segments = kit.segments_of(filter_bits)
    prints = docs.select(text_col).mapInArrow(_fingerprints(min_chars, segments), "seg int, h long, n int")
    found = prints.repartition("seg").sortWithinPartitions("seg").mapInArrow(_twice_filters(filter_bits // segments), "seg int, bits binary").collect()
    return kit.BitFilter({r["seg"]: bytes(r["bits"]) for r in found}, filter_bits)


def _marked(min_chars: int, twice, names: list[str], text_at: int):
    """Adds the suspected keys of each row."""

    def run(batches):
        for b in batches:
            for lo, hi, buf, offs in kit.chunks(b.column(text_at)):
                first, last, own, h, low = _long_keys(buf, offs, min_chars)
                hit = twice.value.hits(h)
                rows: list[list[str]] = [[] for _ in range(hi - lo)]
                for o, k in zip(own[hit].tolist(), kit.texts_of(low, first[hit], last[hit])):
                    rows[o].append(k)
                keys = [list(dict.fromkeys(r)) for r in rows]
                yield pa.RecordBatch.from_arrays([*b.slice(lo, hi - lo).columns, pa.array(keys, pa.list_(pa.string()))], names)

    return run


def _cut(text_at: int, drop_at: int, min_chars: int, names: list[str]):
    """Replaces the text by its kept lines; adds both counts."""
    import re

    blanks = " \t\n\x0b\f\r"
    low = {i: i + 32 for i in range(65, 91)}

    def run(batches):
        for b in batches:
            for lo, hi, _, _ in kit.chunks(b.column(text_at)):
                part = b.slice(lo, hi - lo)
                kept, total, gone = [], [], []
                for t, d in zip(part.column(text_at).to_pylist(), part.column(drop_at).to_pylist()):
                    parts = (t or "").split("\n")
                    bad = set(d or ())
                    stay = [x for x in parts if x.strip(blanks).translate(low) not in bad] if bad else parts
                    kept.append("\n".join(stay) if bad else t)
                    total.append(len(parts))
                    gone.append(len(parts) - len(stay))
                cols = [c for k, c in enumerate(part.columns) if k != drop_at]
                cols[text_at] = pa.array(kept, pa.string())
                yield pa.RecordBatch.from_arrays([*cols, pa.array(total, pa.int64()), pa.array(gone, pa.int64())], names)

    return run


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = 40, min_docs: int = 5, filter_bits: int | None = None) -> DataFrame:
    """docs with repeated lines cut from the text, n_lines (before) and n_dropped.

    filter_bits, a power of two, is a matter of speed alone; None: by the number of rows.
    """
    spark = docs.sparkSession
    sus, drop, h, name, total, gone = kit.taken_name(docs, "_suspects", "_drop", "_print", "_name", "n_lines", "n_dropped")
    docs = docs.withColumn(text_col, F.col(text_col).cast("string"))
    filter_bits = filter_bits or kit.filter_bits_for(docs.count())
    twice = spark.sparkContext.broadcast(twice_seen(docs, text_col, min_chars, filter_bits))
    only = docs.select(F.col(id_col).alias("id"), F.xxhash64(text_col).alias("h"), F.col(text_col).alias("text"))
    schema = T.StructType([*only.schema.fields, T.StructField("keys", T.ArrayType(T.StringType()))])
    marked = only.mapInArrow(_marked(min_chars, twice, schema.names, 2), schema).where(F.size("keys") > 0)
    # A row is named by its id and its text's fingerprint, so that rows with one id keep apart.
    pairs = kit.stored(marked.select("id", "h", F.explode("keys").alias("key")), "suspects")
    found = kit.stored(pairs.select("id", "key").distinct().groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.max("id").alias("last")).where(F.col("n") >= min_docs), "repeated")
    hits = kit.hot_join(pairs, found, "key", "n", ["id", "h"])
    drops = hits.where(F.col("last").isNotNull() & ~F.col("id").eqNullSafe(F.col("last"))).groupBy(F.col("id").alias("_id"), F.col("h").alias("_h")).agg(F.collect_set("key").alias(drop))
    drops = kit.stored(drops, "drops")
    # Only texts that lose a line are shuffled to their lines.
    touched = spark.sparkContext.broadcast(kit.BitFilter.of(drops.select(F.xxhash64("_id", "_h").alias("p")), filter_bits >> 2))
    named = docs.withColumn(h, F.xxhash64(text_col)).withColumn(name, F.xxhash64(id_col, h))

    def pick(wanted: bool):
        def run(batches):
            for b in batches:
                hit = touched.value.hits(b.column(b.num_columns - 1).to_numpy().view(np.uint64)) == wanted
                if hit.any():
                    yield b.filter(pa.array(hit))

        return named.mapInArrow(run, named.schema)

    dirty, clean = pick(True), pick(False).drop(h, name)
    # Never by broadcast: two Python steps in one stage take two workers for each core, and executors keep them.
    joined = dirty.join(drops.hint("merge"), dirty[id_col].eqNullSafe(drops["_id"]) & (dirty[h] == drops["_h"]), "left").select(*[dirty[c] for c in docs.columns], drop)
    out = T.StructType([*docs.schema.fields, T.StructField(total, T.LongType()), T.StructField(gone, T.LongType())])
    cut = joined.mapInArrow(_cut(docs.columns.index(text_col), len(docs.columns), min_chars, out.names), out)
    whole = clean.withColumns({total: (F.coalesce(F.regexp_count(text_col, F.lit("\n")), F.lit(0)) + 1).cast("long"), gone: F.lit(0).cast("long")})
    return whole.unionByName(cut)


def line_dedup(spark, sf_dir: str) -> DataFrame:
    """op2 over whole texts of documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = dedup_lines(docs)
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


def oracle() -> str:
    blanks = "' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)"
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    return f"""
WITH split AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
         generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos
  FROM documents
), keyed AS (
  SELECT *, translate(trim(line, {blanks}), '{upper}', '{lower}') AS key FROM split
), bad AS (
  SELECT key, max(doc_id) AS last FROM keyed WHERE length(key) >= 40 GROUP BY key HAVING count(DISTINCT doc_id) >= 5
), judged AS (
  SELECT k.doc_id, k.pos, k.line, b.key IS NOT NULL AND k.doc_id <> b.last AS gone FROM keyed k LEFT JOIN bad b ON k.key = b.key
)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM judged GROUP BY doc_id
"""
