"""Removal of repeated byte strings: a depth-limited radix sort of suffixes.

Suffixes are ordered by their first WIDTH bytes only; suffixes that stay equal
through all digits are exactly the repeated windows.  The passes go from the
most significant digit on, and a suffix that is alone in its group drops out.

1. The first digit is not the leading byte but the window's anchor: its smallest
   GRAM-byte gram (by fingerprint, leftmost of equals), a function of the
   window's bytes alone, so equal windows share it, and its place in them.
   Neighbouring windows share an anchor, too, so this pass shuffles one
   fingerprint for about 27 suffixes, a stretch.
2. Of equal stretches (128-bit BLAKE2b of their bytes) the earliest stands for
   all, whatever their number; the others are found.
3. The second digit: windows whose anchor lies in the same third of the window
   have some 75 bytes in common, whose fingerprint splits the anchor's suffixes.
   Only stretches that still share it are sent as text.
4. The remaining digits, 25 bytes each and the outer ones first, are sorted
   within a task (by fingerprints); groups that stay equal are compared byte by
   byte.  Where more than GROUP stretches share both digits, the last digit is
   the whole window (128-bit BLAKE2b), dealt anew, with partial aggregation.

A false removal needs two different byte strings of one 128-bit BLAKE2b: under
n * n / 2^129 for n stretches, 1e-13 for 10^13 of them.

Cases: null or empty texts have nothing to remove; texts under WIDTH bytes
neither; ids must cast to BIGINT; a null id sorts before all ids; rows with one
id are one document and no repeats of each other at one and the same place; ties
cannot occur beyond that, as starts have an order; very long texts are handled
whole; an empty table gives an empty result; extra columns stay.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F, types as T

from . import kit

WIDTH, GRAM, DIGITS, CLASSES = 100, 24, 4, 3
GROUP = 2_000  # stretches of one second digit that one task sorts
SORTED_ROWS = 20_000
CONFIRMED = 50_000  # windows compared byte by byte at once


def _sliding_least(v: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each w neighbours."""
    n = len(v)
    pad = np.full(-n % w, np.iinfo(np.uint64).max, np.uint64)
    blocks = np.concatenate((v, pad)).reshape(-1, w)
    left = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    right = np.minimum.accumulate(blocks, axis=1).ravel()
    return np.minimum(left[: n - w + 1], right[w - 1 : n])


def anchors(buf: np.ndarray, offs: np.ndarray, spans: kit.Spans, width: int = WIDTH, gram: int = GRAM):
    """Runs of windows with one anchor: fingerprint, anchor, first window, number of windows, owner."""
    z = np.zeros(0, np.int64)
    if len(buf) < width:
        return np.zeros(0, np.uint64), z, z, z, z
    at = np.arange(len(buf) - gram + 1)
    g = spans.prints(at, at + gram)
    least = _sliding_least((g & np.uint64(0xFFFFFFFF00000000)) | at.astype(np.uint64), width - gram + 1)
    start = np.arange(len(least))
    own = np.searchsorted(offs, start, "right") - 1
    ok = start + width <= offs[own + 1]
    start, own, a = start[ok], own[ok], (least[ok] & np.uint64(0xFFFFFFFF)).astype(np.int64)
    if not len(start):
        return np.zeros(0, np.uint64), z, z, z, z
    new = np.ones(len(start), bool)
    new[1:] = (a[1:] != a[:-1]) | (own[1:] != own[:-1])
    first = np.flatnonzero(new)
    m = np.diff(np.concatenate((first, [len(start)])))
    # Mixed anew: minima are small, and filters and tasks are dealt by upper bits.
    return kit.mix(g[a[first]] ^ np.uint64(0x5851F42D4C957F2D)), a[first], start[first], m, own[first]


def _digest(data: bytes) -> bytes:
    return hashlib.blake2b(data, digest_size=16).digest()


def _thirds(width: int) -> list[tuple[int, int]]:
    """Least and largest place of the anchor in the windows of each class."""
    places = width - GRAM + 1
    each = -(-places // CLASSES)
    return [(k, min(k + each, places) - 1) for k in range(0, places, each)]


def second_digits(spans: kit.Spans, a, start, m, width: int):
    """For each class: rows that have windows of it, and the fingerprint of the bytes these have in common."""
    rel = a - start  # the anchor's place in a stretch's first window; one less in each further one
    for k, (lo, hi) in enumerate(_thirds(width)):
        has = np.flatnonzero((rel >= lo) & (rel - m + 1 <= hi))
        with np.errstate(over="ignore"):
            yield k, lo, hi, has, kit.mix(spans.prints(a[has] - lo, a[has] - hi + width) + np.uint64(k))


def _anchor_prints(width: int):
    def run(batches):
        powers = kit.Powers()
        for b in batches:
            for _, _, buf, offs in kit.chunks(b.column(0)):
                h, *_ = anchors(buf, offs, kit.Spans(buf, powers), width)
                if len(h):
                    h, n = np.unique(h, return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(np.minimum(n, 2).astype(np.int32))], ["h", "n"])

    return run


STRETCH = "doc long, th long, lo long, m long, c binary, digits array<long>"


def _stretches(width: int, repeated):
    """Stretches whose anchor is seen again, with their second digits; within a chunk of texts only the first of equal ones, the others as found spans (no name c)."""

    def run(batches):
        powers = kit.Powers()
        for b in batches:
            doc, th = b.column(0).to_numpy(), b.column(1).to_numpy()
            for lo, _, buf, offs in kit.chunks(b.column(2)):
                spans = kit.Spans(buf, powers)
                h, a, start, m, own = anchors(buf, offs, spans, width)
                if not len(h):
                    continue
                k = np.flatnonzero(repeated.value.hits(h))
                if not len(k):
                    continue
                a, start, m, own = a[k], start[k], m[k], own[k]
                end, raw = start + m - 1 + width, buf.tobytes()
                names = b"".join([_digest(raw[i:j]) for i, j in zip(start.tolist(), end.tolist())])
                body, other = np.frombuffer(names, np.uint64).reshape(-1, 2).T
                d, t, place = doc[lo + own], th[lo + own], start - offs[own]
                order = np.lexsort((place, d, other, body))
                same = np.zeros(len(order), bool)
                same[1:] = (body[order][1:] == body[order][:-1]) & (other[order][1:] == other[order][:-1])
                # Rows with one id at one place are no repeats of each other.
                first = np.maximum.accumulate(np.where(same, 0, np.arange(len(order))))
                twin = same & (d[order] == d[order][first]) & (place[order] == place[order][first])
                gone = np.zeros(len(order), bool)
                gone[order] = same & ~twin
                keep = np.flatnonzero(~gone)
                codes = [names[16 * i : 16 * i + 16] for i in keep.tolist()]
                digits = np.zeros((len(keep), CLASSES), np.int64)
                some = np.zeros(digits.shape, bool)
                for c, _, _, has, x in second_digits(spans, a[keep], start[keep], m[keep], width):
                    digits[has, c], some[has, c] = x.view(np.int64), True
                at = np.concatenate(([0], np.cumsum(some.sum(axis=1)))).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(at), pa.array(digits[some]))
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (d[keep], t[keep], place[keep], m[keep])] + [pa.array(codes, pa.binary()), lists], ["doc", "th", "lo", "m", "c", "digits"])
                lost = np.flatnonzero(gone)
                if len(lost):
                    lost = lost[np.lexsort((place[lost], t[lost], d[lost]))]
                    x, y, s, e = d[lost], t[lost], place[lost], place[lost] + m[lost] - 1 + width
                    new = np.ones(len(lost), bool)
                    new[1:] = (x[1:] != x[:-1]) | (y[1:] != y[:-1]) | (s[1:] > e[:-1])
                    f = np.flatnonzero(new)
                    top = np.maximum.reduceat(e, f)
                    n = len(f)
                    yield pa.RecordBatch.from_arrays([pa.array(x[f]), pa.array(y[f]), pa.array(s[f]), pa.array(top - s[f] - width + 1), pa.nulls(n, pa.binary()), pa.nulls(n, pa.list_(pa.int64()))], ["doc", "th", "lo", "m", "c", "digits"])

    return run


BODY = "h long, doc long, th long, lo long, m long, rel int, many boolean, body binary"


def _bodies(width: int, own_rows, shared, crowded):
    """The text of the stretches that stand for themselves, cut to the windows of each second digit they share. A filter's false hit is a true stretch, too, and does no harm."""

    def run(batches):
        powers = kit.Powers()
        for b in batches:
            doc, th = b.column(0).to_numpy(), b.column(1).to_numpy()
            for lo, _, buf, offs in kit.chunks(b.column(2)):
                spans = kit.Spans(buf, powers)
                h, a, start, m, own = anchors(buf, offs, spans, width)
                if not len(h):
                    continue
                k = np.flatnonzero(own_rows.value.hits(kit.spark_hash(doc[lo + own], start - offs[own]).view(np.uint64)))
                if not len(k):
                    continue
                a, start, m, own, raw = a[k], start[k], m[k], own[k], buf.tobytes()
                for _, least, most, has, x in second_digits(spans, a, start, m, width):
                    hit = shared.value.hits(x)
                    has, x = has[hit], x[hit]
                    if not len(has):
                        continue
                    rel = a[has] - start[has]
                    top = np.minimum(rel, most)
                    n = top - np.maximum(least, rel - m[has] + 1) + 1
                    at, o = a[has] - top, own[has]
                    bodies = [raw[i:j] for i, j in zip(at.tolist(), (at + n - 1 + width).tolist())]
                    yield pa.RecordBatch.from_arrays([pa.array(x.view(np.int64)), pa.array(doc[lo + o]), pa.array(th[lo + o]), pa.array(at - offs[o]), pa.array(n), pa.array(top.astype(np.int32)), pa.array(crowded.value.hits(x)), pa.array(bodies, pa.binary())], ["h", "doc", "th", "lo", "m", "rel", "many", "body"])

    return run


def _windows(table: pa.Table, width: int):
    """All windows of the stretches: row, shift and the fingerprint of a digit (start, end within the window)."""
    m = table.column("m").to_numpy()
    buf, offs = kit.string_parts(table.column("body"))
    row = np.repeat(np.arange(len(m)), m)
    shift = np.arange(len(row)) - np.repeat(np.cumsum(m) - m, m)
    return row, shift, offs[:-1][row] + shift, buf


def _equal_to_first(buf: np.ndarray, at: np.ndarray, first: np.ndarray, width: int) -> np.ndarray:
    """Whether each window has the bytes of the first one of its group."""
    out = np.ones(len(at), bool)
    rows = np.lib.stride_tricks.sliding_window_view(buf, width)
    for k in range(0, len(at), CONFIRMED):
        part = slice(k, k + CONFIRMED)
        out[part] = (rows[at[part]] == rows[at[first[part]]]).all(axis=1)
    return out


def _sorted_spans(width: int, digits: int = DIGITS):
    """The remaining passes over the stretches of whole second digits (h first); found spans of later equals."""

    def spans_of(table):
        row, shift, at, buf = _windows(table, width)
        prints = kit.Spans(buf, kit.Powers())
        doc, lo, rel = (table.column(c).to_numpy() for c in ("doc", "lo", "rel"))
        h = table.column("h").to_numpy().view(np.uint64)
        live = np.arange(len(row))
        # The middle is what the second digit has in common: the outer bytes tell suffixes apart first.
        cuts = sorted(range(digits), key=lambda k: -abs(2 * k - digits + 1))
        with np.errstate(over="ignore"):
            key = kit.mix(h[row] + (rel[row] - shift).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
            for k in [*cuts, None]:
                _, code, n = np.unique(key, return_inverse=True, return_counts=True)
                more = n[code] > 1
                live, key = live[more], key[more]
                if k is None or not len(live):
                    break
                a, b = at[live] + width * k // digits, at[live] + width * (k + 1) // digits
                key = kit.mix(key * np.uint64(0xD6E8FEB86659FD93) + prints.prints(a, b))
        if not len(live):
            return None
        d, s = doc[row[live]], lo[row[live]] + shift[live]
        order = np.lexsort((s, d, key))
        key, d, s, live = key[order], d[order], s[order], live[order]
        first = np.maximum.accumulate(np.where(np.concatenate(([True], key[1:] != key[:-1])), np.arange(len(key)), 0))
        same = _equal_to_first(buf, at[live], first, width)
        if not same.all():  # different bytes of one fingerprint: these groups are told apart by the bytes themselves
            raw = buf.tobytes()
            seen: dict[tuple, int] = {}
            for i in np.flatnonzero(np.isin(first, first[~same])).tolist():
                first[i] = seen.setdefault((int(first[i]), raw[at[live[i]] : at[live[i]] + width]), i)
        late = (d != d[first]) | (s != s[first])
        return _merged(row[live[late]], s[late], table, width) if late.any() else None

    def run(batches):
        for t in _bounded_groups(batches):
            got = spans_of(t)
            if got is not None:
                yield got

    return run


def _merged(row, s, table, width):
    """Runs of neighbouring windows of one stretch as spans (doc, th, start, stop)."""
    order = np.lexsort((s, row))
    row, s = row[order], s[order]
    new = np.ones(len(s), bool)
    new[1:] = (row[1:] != row[:-1]) | (s[1:] != s[:-1] + 1)
    f = np.flatnonzero(new)
    last = np.concatenate((f[1:], [len(s)])) - 1
    doc, th = table.column("doc").to_numpy(), table.column("th").to_numpy()
    return pa.RecordBatch.from_arrays([pa.array(doc[row[f]]), pa.array(th[row[f]]), pa.array(s[f]), pa.array(s[last] + width)], ["doc", "th", "start", "stop"])


def _bounded_groups(batches):
    """Tables of whole anchors (first column h, sorted), about SORTED_ROWS rows each."""
    held, rows = [], 0
    for b in batches:
        if not b.num_rows:
            continue
        if rows >= SORTED_ROWS:
            h, last = b.column(0).to_numpy(), held[-1].column(0)[held[-1].num_rows - 1].as_py()
            cut = int(np.argmax(h != last)) if (h != last).any() else b.num_rows
            if cut:
                held.append(b.slice(0, cut))
            if cut < b.num_rows:
                yield pa.Table.from_batches(held)
                held, rows, b = [], 0, b.slice(cut)
            else:
                continue
        held.append(b)
        rows += b.num_rows
    if held:
        yield pa.Table.from_batches(held)


def _exploded(width: int):
    """A 128-bit name for each window."""

    def run(batches):
        for b in batches:
            for i in range(0, b.num_rows, 2000):
                t = pa.Table.from_batches([b.slice(i, 2000)])
                row, shift, at, buf = _windows(t, width)
                raw = buf.tobytes()
                names = pa.array([_digest(raw[k : k + width]) for k in at.tolist()], pa.binary())
                doc, th, lo = (t.column(c).to_numpy() for c in ("doc", "th", "lo"))
                yield pa.RecordBatch.from_arrays([names, pa.array(doc[row]), pa.array(th[row]), pa.array(lo[row] + shift)], ["c", "doc", "th", "lo"])

    return run


def _place():
    """Order of a start: document, then position; a fixed-length number, so that hashing can aggregate it."""
    return F.col("doc").cast("decimal(20,0)") * F.lit(1 << 33).cast("decimal(11,0)") + F.col("lo").cast("decimal(11,0)")


def repeated_spans(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """(doc, th, start, stop) of repeated stretches of docs (doc, th, text); they may overlap."""
    spark = docs.sparkSession
    bits = kit.filter_bits_for(4 * docs.count())
    give = lambda df, n=bits: spark.sparkContext.broadcast(kit.BitFilter.of(df, n))
    prints = docs.select("text").mapInArrow(_anchor_prints(width), "h long, n int")
    seen = give(prints.groupBy("h").agg(F.sum("n").alias("n")).where("n > 1").select("h"))
    rows = kit.stored(docs.select("doc", "th", "text").mapInArrow(_stretches(width, seen), STRETCH), "stretches")
    span = lambda df: df.select("doc", "th", F.col("lo").alias("start"), (F.col("lo") + F.col("m") - 1 + width).alias("stop"))
    out = span(rows.where("c is null"))
    rows = rows.where("c is not null")
    same = kit.stored(rows.groupBy("c").agg(F.count(F.lit(1)).alias("n"), F.min(_place()).alias("least")).where("n > 1"), "same")
    late = F.col("least").isNotNull() & (F.col("least") != _place())
    judged = kit.stored(kit.hot_join(rows, same, "c", "n", ["doc", "lo"]).select("doc", "th", "lo", "m", "digits", late.alias("late")), "judged")
    out = out.unionByName(span(judged.where("late")))
    own = judged.where("not late")
    per = kit.stored(own.select(F.explode("digits").alias("h")).groupBy("h").agg(F.count(F.lit(1)).alias("g")).where("g > 1"), "digits")
    filters = give(own.select(F.xxhash64("doc", "lo").alias("p"))), give(per.select("h")), give(per.where(F.col("g") > GROUP).select("h"), bits >> 4)
    left = kit.stored(docs.select("doc", "th", "text").mapInArrow(_bodies(width, *filters), BODY), "bodies")
    few = left.where("not many").select("h", "doc", "th", "lo", "m", "rel", "body").repartition("h").sortWithinPartitions("h")
    out = out.unionByName(few.mapInArrow(_sorted_spans(width), "doc long, th long, start long, stop long"))
    many = left.where("many").select("doc", "th", "lo", "m", "body").mapInArrow(_exploded(width), "c binary, doc long, th long, lo long")
    names = kit.stored(many.groupBy("c").agg(F.count(F.lit(1)).alias("n"), F.min(_place()).alias("least")).where("n > 1"), "windows")
    hits = kit.hot_join(many, names, "c", "n", ["doc", "lo"]).where("least is not null").where(F.col("least") != _place())
    return out.unionByName(hits.select("doc", "th", F.col("lo").alias("start"), (F.col("lo") + width).alias("stop")))


def _cut(text_at: int, spans_at: int, names):
    def run(batches):
        for b in batches:
            bodies, sizes, gone, runs = [], [], [], []
            for text, spans in zip(b.column(text_at).to_pylist(), b.column(spans_at).to_pylist()):
                raw = (text or "").encode()
                parts, done, n, k = [], 0, 0, 0
                stop = -1
                for s in sorted((x["start"], x["stop"]) for x in spans or ()):
                    if s[0] > stop:
                        k += 1
                        parts.append(raw[done : s[0]])
                        n += s[1] - s[0]
                        done = stop = s[1]
                    elif s[1] > stop:
                        n += s[1] - stop
                        done = stop = s[1]
                parts.append(raw[done:])
                bodies.append(b"".join(parts))
                sizes.append(len(raw))
                gone.append(n)
                runs.append(k)
            keep = [c for i, c in enumerate(b.columns) if i != spans_at]
            yield pa.RecordBatch.from_arrays([*keep, pa.array(bodies, pa.binary()), pa.array(sizes, pa.int64()), pa.array(gone, pa.int64()), pa.array(runs, pa.int64())], names)

    return run


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH) -> DataFrame:
    """docs with kept_bytes, n_bytes, n_removed and n_spans."""
    doc, th, spans, *new = kit.taken_name(docs, "_doc", "_th", "_spans", "kept_bytes", "n_bytes", "n_removed", "n_spans")
    keyed = docs.withColumns({text_col: F.col(text_col).cast("string"), doc: F.coalesce(F.col(id_col).cast("long"), F.lit(-(1 << 63))), th: F.xxhash64(text_col)})
    found = repeated_spans(keyed.select(F.col(doc).alias("doc"), F.col(th).alias("th"), F.col(text_col).alias("text")), width)
    found = found.groupBy(F.col("doc").alias("_d"), F.col("th").alias("_t")).agg(F.collect_set(F.struct("start", "stop")).alias(spans))
    found = kit.stored(found, "spans")
    # Only texts with something to remove are shuffled to their spans.
    touched = docs.sparkSession.sparkContext.broadcast(kit.BitFilter.of(found.select(F.xxhash64("_d", "_t").alias("p")), kit.filter_bits_for(docs.count())))
    at = docs.columns.index(text_col)

    def pick(wanted: bool):
        def run(batches):
            for b in batches:
                hit = touched.value.hits(kit.spark_hash(b.column(b.num_columns - 2).to_numpy(), b.column(b.num_columns - 1).to_numpy()))
                if (hit == wanted).any():
                    yield b.filter(pa.array(hit == wanted))

        return keyed.mapInArrow(run, keyed.schema)

    dirty = pick(True)
    joined = dirty.join(found, (dirty[doc] == found["_d"]) & (dirty[th] == found["_t"]), "left").select(*docs.columns, spans)
    whole = pick(False).select(*docs.columns, F.lit(None).cast(joined.schema[spans].dataType).alias(spans))
    schema = T.StructType([*joined.schema.fields[:-1], T.StructField(new[0], T.BinaryType()), *[T.StructField(n, T.LongType()) for n in new[1:]]])
    cut = joined.mapInArrow(_cut(at, len(docs.columns), schema.names), schema)
    text = F.coalesce(F.col(text_col), F.lit("")).cast("binary")
    same = whole.drop(spans).withColumns({new[0]: text, new[1]: F.octet_length(text).cast("long"), new[2]: F.lit(0).cast("long"), new[3]: F.lit(0).cast("long")})
    return same.unionByName(cut)


def suffix_dedup(spark, sf_dir: str) -> DataFrame:
    """op7 over whole texts of documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return remove_repeats(docs).select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept_bytes", 256).alias("kept_sha256"))


def oracle() -> str:
    """Every window of 100 bytes as itself; quick enough on small tables only."""
    return """
WITH raw AS (SELECT doc_id, encode(coalesce(text, '')) AS b, octet_length(encode(coalesce(text, ''))) AS n FROM documents),
windows AS (SELECT doc_id, s, b[s + 1 : s + 100] AS w FROM (SELECT doc_id, b, unnest(range(0, n - 99)) AS s FROM raw)),
late AS (SELECT doc_id, s FROM (SELECT doc_id, s, row_number() OVER (PARTITION BY w ORDER BY doc_id, s) AS k FROM windows) WHERE k > 1),
marked AS (SELECT doc_id, s, s > 100 + lag(s, 1, -1000) OVER (PARTITION BY doc_id ORDER BY s) AS fresh FROM late),
runs AS (SELECT doc_id, s, sum(fresh::INT) OVER (PARTITION BY doc_id ORDER BY s) AS run FROM marked),
spans AS (SELECT doc_id, min(s) AS lo, max(s) + 100 AS hi FROM runs GROUP BY doc_id, run),
totals AS (SELECT doc_id, count(*) AS n_spans, sum(hi - lo)::BIGINT AS n_removed, max(hi) AS top FROM spans GROUP BY doc_id),
edges AS (
  SELECT doc_id, lo, lag(hi, 1, 0) OVER (PARTITION BY doc_id ORDER BY lo) AS past FROM spans
  UNION ALL SELECT doc_id, n, coalesce(top, 0) FROM raw LEFT JOIN totals USING (doc_id)
),
kept AS (SELECT doc_id, sha256(unhex(string_agg(hex(b[past + 1 : lo]), '' ORDER BY lo, past))) AS kept_sha256 FROM edges JOIN raw USING (doc_id) GROUP BY doc_id)
SELECT doc_id, n AS n_bytes, coalesce(n_removed, 0) AS n_removed, coalesce(n_spans, 0) AS n_spans, kept_sha256
FROM raw LEFT JOIN totals USING (doc_id) JOIN kept USING (doc_id)
"""
