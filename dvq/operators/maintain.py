"""Keeping a synopsis up to date under inserted, deleted and changed rows, in batches.

A change feed has seq, op and the row's columns.  op: I (inserted), D (deleted,
with the old row), U- and U+ (old and new row of a change).  All changes of a
row key in a batch come down to its first old and its last new image; images of
values below the current level are dropped before any shuffle.
"""

from __future__ import annotations

import random

import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame, Window, functions as F

from ..functions.hashing import priority
from ..reference import Pairing
from .build import bottom_t
from .synopsis import DistinctSynopsis, choose_level


def net_changes(feed: DataFrame, row_key: list[str]) -> DataFrame:
    """One old image (if the row was there before) and one new image (if it is there now) for each row key, as op D and I."""
    w = Window.partitionBy(*row_key)
    marked = feed.withColumns({"_first": F.row_number().over(w.orderBy("seq")), "_last": F.row_number().over(w.orderBy(F.desc("seq")))})
    old = marked.where((F.col("_first") == 1) & F.col("op").isin("D", "U-")).withColumn("op", F.lit("D"))
    new = marked.where((F.col("_last") == 1) & F.col("op").isin("I", "U+")).withColumn("op", F.lit("I"))
    return old.unionByName(new).drop("_first", "_last")


def apply(syn: DistinctSynopsis, feed: DataFrame, batch_id: int | None = None) -> DistinctSynopsis:
    """The synopsis after a batch. A batch id that is not above the last one is a repetition and changes nothing."""
    m = syn.meta
    if batch_id is not None and batch_id <= m.last_batch_id:
        return syn
    h, target, key = m.hash, m.target, m.row_key
    source = [c for c in feed.columns if c not in ("seq", "op")]
    admitted = feed
    for c in target:
        admitted = admitted.where(F.col(c).isNotNull())
    bucket = h.bucket(admitted, target)
    admitted = admitted.withColumn("_bucket", bucket).where(h.admits(F.col("_bucket"), m.cur_level))  # almost all end here
    net = net_changes(admitted, key).withColumns({"_lvl": h.level(F.col("_bucket")), "_pri": priority(admitted, key, m.seed)}).persist(StorageLevel.DISK_ONLY)
    held = [net]
    dels, adds = net.where("op = 'D'"), net.where("op = 'I'")
    delta = net.groupBy(*target).agg(F.sum(F.when(F.col("op") == "I", 1).otherwise(0)).alias("_adds"), F.sum(F.when(F.col("op") == "D", 1).otherwise(0)).alias("_dels"), F.first("_bucket").alias("_b"), F.first("_lvl").alias("_l"))
    counts = syn.counts.join(delta, target, "full").select(
        *target,
        F.coalesce("_bucket", "_b").alias("_bucket"),
        F.coalesce("_lvl", "_l").alias("_lvl"),
        F.coalesce("n_rows", F.lit(0)).cast("long").alias("_before"),
        F.coalesce("n_kept", F.lit(0)).alias("_kept"),
        F.coalesce("_adds", F.lit(0)).alias("_adds"),
        F.coalesce("_dels", F.lit(0)).alias("_dels"),
        F.coalesce("coin", F.lit(False)).alias("coin"),
        F.coalesce("owed_in", F.lit(0)).cast("long").alias("owed_in"),
        F.coalesce("owed_out", F.lit(0)).cast("long").alias("owed_out"),
    ).persist(StorageLevel.DISK_ONLY)
    held.append(counts)
    # By coin: values that had deletions while some of their rows were not kept, now or before.
    by_coin = F.col("coin") | ((F.col("_dels") > 0) & (F.col("_before") > F.col("_kept")))
    special = counts.where(by_coin & (F.col("_adds") + F.col("_dels") > 0))
    plain_counts = counts.where(~(by_coin & (F.col("_adds") + F.col("_dels") > 0)))
    cap = m.cap if m.cap is not None else 1 << 62
    special_keys = special.select(*target)
    if not special_keys.isEmpty():
        base = syn.rows.join(special_keys, target, "left_semi").withColumn("_what", F.lit("K")).withColumn("_seq", F.lit(0).cast("long"))
        moves = net.join(special_keys, target, "left_semi").withColumn("_what", F.col("op")).withColumn("_seq", F.col("seq").cast("long")).withColumn("_slot", F.lit(0)).drop("seq", "op")
        both = base.select(*source, "_bucket", "_lvl", "_pri", "_slot", "_what", "_seq").unionByName(moves.select(*source, "_bucket", "_lvl", "_pri", "_slot", "_what", "_seq"))
        both = both.join(special.select(*target, "_before", "owed_in", "owed_out"), target)
        columns = [*source, "_bucket", "_lvl", "_pri", "_slot"]
        schema = both.select(*columns, F.col("_before").alias("n_rows"), "owed_in", "owed_out", F.lit(False).alias("_row")).schema

        names_of, outcome = [f.name for f in schema], ("n_rows", "owed_in", "owed_out", "_slot", "_row")

        def one_value(table: pa.Table) -> pa.Table:  # rows stay in Arrow: only their places are decided here
            table = table.sort_by([(c, "ascending") for c in ("_seq", "_what", "_pri")])
            what = table.column("_what").to_pylist()
            names = [tuple(map(str, r)) for r in zip(*(table.column(c).to_pylist() for c in key))]
            start = [table.column(c)[0].as_py() for c in ("_before", "owed_in", "owed_out")]
            rng = random.Random("|".join([str(m.seed), str(m.version), *[str(table.column(c)[0].as_py()) for c in target]]))
            state = Pairing(cap, start[0], [n for n, w in zip(names, what) if w == "K"], start[1], start[2], rng)
            for n, w in zip(names, what):
                if w != "K":
                    (state.delete if w == "D" else state.insert)(n)
            last = {n: i for i, (n, w) in enumerate(zip(names, what)) if w != "D"}
            places = [last[n] for n in state.kept]
            out = table.take(pa.array(places or [0], pa.int64()))
            size = out.num_rows
            new = {"n_rows": [state.n] * size, "owed_in": [state.owed_in] * size, "owed_out": [state.owed_out] * size, "_slot": range(1, size + 1), "_row": [bool(places)] * size}
            kinds = {"_slot": pa.int32(), "_row": pa.bool_()}
            return pa.table([pa.array(list(new[c]), kinds.get(c, pa.int64())) if c in outcome else out.column(c) for c in names_of], names=names_of)

        done = both.groupBy(*target).applyInArrow(one_value, schema).persist(StorageLevel.DISK_ONLY)
        held.append(done)
        coin_rows = done.where("_row").select(*columns)
        coin_counts = done.groupBy(*target).agg(F.first("_bucket").alias("_bucket"), F.first("_lvl").alias("_lvl"), F.first("n_rows").alias("n_rows"), F.sum(F.col("_row").cast("int")).cast("int").alias("n_kept"), (F.first("owed_in") + F.first("owed_out") >= 0).alias("coin"), F.first("owed_in").alias("owed_in"), F.first("owed_out").alias("owed_out")).where("n_rows > 0")
        more = m.more | {"coins": True}
    else:
        coin_rows = coin_counts = None
        more = m.more
    rest = syn.rows.join(special_keys, target, "left_anti").join(dels.select(*key, *[c for c in target if c not in key]), [*key, *[c for c in target if c not in key]], "left_anti")
    fresh = adds.join(special_keys, target, "left_anti").drop("seq", "op")
    rows = rest.drop("_slot").unionByName(fresh.select(*rest.drop("_slot").columns))
    rows = bottom_t(rows, target, m.cap, key)
    n = F.col("_before") + F.col("_adds") - F.col("_dels")
    new_counts = plain_counts.select(*target, "_bucket", "_lvl", n.cast("long").alias("n_rows"), (n if m.cap is None else F.least(n, F.lit(m.cap))).cast("int").alias("n_kept"), "coin", "owed_in", "owed_out").where("n_rows > 0")
    if coin_counts is not None:
        rows, new_counts = rows.select(*coin_rows.columns).unionByName(coin_rows), new_counts.unionByName(coin_counts.select(*new_counts.columns))
    meta = m.with_(version=m.version + 1, last_batch_id=m.last_batch_id if batch_id is None else batch_id, more=more)
    out = DistinctSynopsis(rows, new_counts, meta).raised(choose_level(new_counts, meta))
    _held[id(out)] = held
    return out


_held: dict[int, list[DataFrame]] = {}


def release(syn: DistinctSynopsis) -> None:
    """Frees what a batch has held on the executors' disks, once its outcome is stored; without it the tables last as long as the session."""
    for df in _held.pop(id(syn), []):
        df.unpersist()


def insert(syn: DistinctSynopsis, rows: DataFrame, batch_id: int | None = None) -> DistinctSynopsis:
    return apply(syn, rows.withColumns({"seq": F.lit(0).cast("long"), "op": F.lit("I")}), batch_id)


def delete(syn: DistinctSynopsis, rows: DataFrame, batch_id: int | None = None) -> DistinctSynopsis:
    return apply(syn, rows.withColumns({"seq": F.lit(0).cast("long"), "op": F.lit("D")}), batch_id)


def update(syn: DistinctSynopsis, old: DataFrame, new: DataFrame, batch_id: int | None = None) -> DistinctSynopsis:
    """Changed rows as old and new images; a changed target is a deletion and an insertion."""
    feed = old.withColumns({"seq": F.lit(0).cast("long"), "op": F.lit("U-")}).unionByName(new.withColumns({"seq": F.lit(1).cast("long"), "op": F.lit("U+")}))
    return apply(syn, feed, batch_id)


def needs_rescan(syn: DistinctSynopsis, min_fill: float = 0.25) -> bool:
    """Whether deletions have emptied it so far that a new scan pays: the level never falls by itself."""
    return syn.meta.cur_level > 0 and int(syn.space().first()["charged"]) < syn.meta.budget * min_fill
