"""Building synopses: two scans with built-in operators, or a single scan with local synopses."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import StorageLevel
from pyspark.sql import DataFrame, Window, functions as F

from ..functions.hashing import LevelHash, canonical, priority
from .synopsis import DistinctSynopsis, Meta, choose_level, cost_of


def _present(df: DataFrame, target: list[str]) -> DataFrame:
    for c in target:
        df = df.where(F.col(c).isNotNull())
    return df


def value_counts(df: DataFrame, target: list[str], h: LevelHash) -> DataFrame:
    """Rows of each value with its bucket and level; reads the target's columns only."""
    per = _present(df, target).groupBy(*target).agg(F.count(F.lit(1)).alias("n_rows"))
    per = per.withColumn("_bucket", h.bucket(per, target))
    return per.withColumn("_lvl", h.level(F.col("_bucket")))


def bottom_t(df: DataFrame, target: list[str], cap: int | None, row_key: list[str]) -> DataFrame:
    """Up to cap rows of each value, by priority: a uniform choice that merges and repeats alike."""
    w = Window.partitionBy(*target).orderBy("_pri", *row_key)
    out = df.withColumn("_slot", F.row_number().over(w))
    return out if cap is None else out.where(F.col("_slot") <= cap)


def reservoir(df: DataFrame, target: list[str], cap: int, order: list[str], seed: int = 0) -> DataFrame:
    """Up to cap rows of each value by coins in scan order, a random old row giving way.

    The published form of the cap, for comparison: it holds a value's rows in
    one task, so it is no match for a hot value; ``bottom_t`` is.
    """
    names = df.columns
    places = [(c, "ascending") for c in order]

    def one_value(table: pa.Table) -> pa.Table:  # Arrow keeps every value as it is, also integers beside nulls
        import random

        table = table.sort_by(places)
        rng = random.Random("|".join([str(seed), *[str(table.column(c)[0].as_py()) for c in target]]))
        kept = list(range(min(cap, table.num_rows)))
        for i in range(cap, table.num_rows):
            if rng.random() * (i + 1) < cap:
                kept[rng.randrange(cap)] = i
        return table.select(names).take(pa.array(kept, pa.int64()))

    return df.groupBy(*target).applyInArrow(one_value, df.schema)


def full_counts(per: DataFrame, target: list[str], cap: int | None) -> DataFrame:
    kept = F.col("n_rows") if cap is None else F.least(F.col("n_rows"), F.lit(cap))
    return per.select(*target, "_bucket", "_lvl", "n_rows", kept.cast("int").alias("n_kept"), F.lit(False).alias("coin"), F.lit(0).cast("long").alias("owed_in"), F.lit(0).cast("long").alias("owed_out"))


def two_phase(df: DataFrame, target, budget: int, cap: int | None, h: LevelHash, row_key: list[str], name: str = "synopsis", charge_counts: bool = True, floor: int = 0) -> DistinctSynopsis:
    """Counts by value fix the level; a second scan keeps the survivors' rows.

    ``floor``: a level that is surely not above the result's (see ``safe_floor``);
    values below it are dropped before the first shuffle.
    """
    target = [target] if isinstance(target, str) else list(target)
    meta = Meta(name, target, list(row_key), budget, cap, 0, h.kind, h.seed, h.bits, h.alpha, h.beta, charge_counts)
    source = _present(df, target)
    while True:
        seen = source.where(h.admits(h.bucket(source, target), floor)) if floor else source
        per = value_counts(seen, target, h)
        level = choose_level(per, meta.with_(cur_level=floor))
        if level > floor or floor == 0:
            break
        floor -= 1  # the bound was too high
    rows = source.withColumn("_bucket", h.bucket(source, target)).where(h.admits(F.col("_bucket"), level))
    rows = rows.withColumns({"_lvl": h.level(F.col("_bucket")), "_pri": priority(source, row_key, h.seed)})
    counts = full_counts(per.where(F.col("_lvl") >= level), target, cap)
    return DistinctSynopsis(bottom_t(rows, target, cap, row_key), counts, meta.with_(cur_level=level))


def safe_floor(df: DataFrame, target, budget: int) -> int:
    """A level that every build reaches: each value costs one row at least. From a sketch, with a margin for its error."""
    target = [target] if isinstance(target, str) else list(target)
    v = df.agg(F.approx_count_distinct(F.struct(*target), 0.02)).first()[0] or 0
    return max(0, math.floor(math.log2(max(0.85 * v, 1) / budget)))


def _reduced(table: pa.Table, level: int, budget: int, cap: int | None, bits: int, charge: bool, key_cols: list[str]) -> tuple[pa.Table, int]:
    """Up to cap rows of each value by priority, at the level that the budget asks for. The first row of a value carries its count in _n."""
    if not table.num_rows:
        return table, level
    table = table.combine_chunks().sort_by([(c, "ascending") for c in ("_key", "_pri", *key_cols)])
    key = table.column("_key").combine_chunks()
    new = np.ones(len(key), bool)
    new[1:] = pc.not_equal(key[1:], key[:-1]).to_numpy(zero_copy_only=False)
    first = np.flatnonzero(new)
    at = np.arange(len(key)) - np.repeat(first, np.diff(np.append(first, len(key))))
    total = np.add.reduceat(table.column("_n").to_numpy(), first)
    n = np.zeros(len(key), np.int64)
    n[first] = total
    bucket = table.column("_bucket").to_numpy()
    cost = total if cap is None else np.minimum(total, cap) + ((total >= cap) if charge else 0)
    while level < bits and cost[bucket[first] < (1 << (bits - level))].sum() >= budget:
        level += 1
    keep = bucket < (1 << (bits - level))
    if cap is not None:
        keep &= at < cap
    place = table.schema.get_field_index("_n")
    table = table.set_column(place, table.schema.field(place), pa.array(n))
    return table.filter(pa.array(keep)), level


def _local(budget, cap, bits, charge, key_cols):
    """Keeps a task's synopsis while rows come, in Arrow throughout; it is reduced whenever twice its budget is held."""

    def run(batches):
        held, rows, level, schema = [], 0, 0, None
        for b in batches:
            schema = b.schema
            if not b.num_rows:
                continue
            level = max(level, pc.max(b.column(schema.get_field_index("_level"))).as_py())
            b = b.filter(pc.less(b.column(schema.get_field_index("_bucket")), 1 << (bits - level)))
            held.append(b)
            rows += b.num_rows
            if rows > max(2 * budget, 4096):
                table, level = _reduced(pa.Table.from_batches(held, schema), level, budget, cap, bits, charge, key_cols)
                held, rows = table.to_batches(), 0  # counts what is new: without a cap a value may hold more than the budget
        if held:
            table, level = _reduced(pa.Table.from_batches(held, schema), level, budget, cap, bits, charge, key_cols)
            at = schema.get_field_index("_level")
            yield from table.set_column(at, schema.field(at), pa.array(np.full(table.num_rows, level, np.int32))).to_batches()

    return run


def merge_rounds(tasks: int, fan_in: int) -> list[int]:
    """Numbers of merging tasks, round by round, until fan_in are left."""
    out = []
    while tasks > fan_in:
        tasks = -(-tasks // max(fan_in, 2))
        out.append(tasks)
    return out or [fan_in]


def one_scan(df: DataFrame, target, budget: int, cap: int | None, h: LevelHash, row_key: list[str], fan_in: int = 64, name: str = "synopsis", charge_counts: bool = True, tasks: int | None = None) -> DistinctSynopsis:
    """A single scan: every task keeps a synopsis under the whole budget, fan_in of them meet in each task of a round, SQL merges the rest.

    tasks: about how many the scan has (None: the square of fan_in); it decides the number of rounds only.
    A task's cost never exceeds the whole's, so its level never passes the final one: nothing that counts is lost.
    """
    target = [target] if isinstance(target, str) else list(target)
    meta = Meta(name, target, list(row_key), budget, cap, 0, h.kind, h.seed, h.bits, h.alpha, h.beta, charge_counts)
    source = _present(df, target)
    rows = source.withColumns({"_bucket": h.bucket(source, target), "_key": canonical(source, target), "_pri": priority(source, row_key, h.seed), "_n": F.lit(1).cast("long"), "_level": F.lit(0)})
    local = _local(budget, cap, h.bits, charge_counts, list(row_key))
    merged = rows.mapInArrow(local, rows.schema)
    for width in merge_rounds(tasks or fan_in * fan_in, fan_in):
        merged = merged.withColumn("_meet", F.pmod(F.spark_partition_id(), F.lit(width))).repartition(width, "_meet").drop("_meet").mapInArrow(local, rows.schema)
    merged = merged.persist(StorageLevel.DISK_ONLY)  # fan_in synopses at most; lost blocks are computed again
    level = int(merged.agg(F.max("_level")).first()[0] or 0)
    merged_rows = merged.where(h.admits(F.col("_bucket"), level)).withColumn("_lvl", h.level(F.col("_bucket")))
    per = merged_rows.groupBy(*target).agg(F.sum("_n").alias("n_rows"), F.first("_bucket").alias("_bucket"), F.first("_lvl").alias("_lvl"))
    level = choose_level(per, meta.with_(cur_level=level))
    counts = full_counts(per.where(F.col("_lvl") >= level), target, cap)
    kept = bottom_t(merged_rows.where(F.col("_lvl") >= level).drop("_key", "_n", "_level"), target, cap, row_key)
    return DistinctSynopsis(kept.select(*source.columns, "_bucket", "_lvl", "_pri", "_slot"), counts, meta.with_(cur_level=level))


def target_counts(df: DataFrame, targets: list, h: LevelHash) -> DataFrame:
    """k, v, n_rows, _bucket, _lvl: rows of each value of each target, counted in one scan."""
    lists = [[t] if isinstance(t, str) else list(t) for t in targets]
    coded = df.select(F.posexplode(F.array(*[canonical(df, t) for t in lists])).alias("k", "v")).where(F.col("v").isNotNull())
    per = coded.groupBy("k", "v").agg(F.count(F.lit(1)).alias("n_rows"))
    return per.withColumn("_bucket", h.bucket(per, ["v"])).withColumn("_lvl", h.level(F.col("_bucket")))


def level_costs(per: DataFrame, cap: int | None, charge: bool = True) -> DataFrame:
    """k, _lvl, cost, n_values: what every level of every target costs, a row for each."""
    return per.groupBy("k", "_lvl").agg(F.sum(cost_of(F.col("n_rows"), cap, charge)).alias("cost"), F.count(F.lit(1)).alias("n_values"))


def level_for(costs: list[tuple[int, int]], budget: int) -> int:
    """The smallest level at which (level, cost) pairs lie under the budget."""
    total = 0
    for level, cost in sorted(costs, reverse=True):
        total += cost
        if total >= budget:
            return level + 1
    return 0


def multi(df: DataFrame, targets: list, budget: int, cap: int | None, seed: int, row_key: list[str], kind: str = "md5_60", share: bool = True) -> dict[str, DistinctSynopsis]:
    """Several targets: one scan counts them all (a row for each target, grouped at once), one scan fetches all their rows.

    Counts and kept rows (the budget's at most) are held on the executors' disks, as every synopsis reads its part of both.
    """
    lists = [[t] if isinstance(t, str) else list(t) for t in targets]
    if kind == "linear":
        raise ValueError("several targets are hashed as text: use md5_60 or xx64")
    each = max((cap or 1) + 2, budget // len(lists)) if share else budget
    h = LevelHash.of(kind, seed)
    per = target_counts(df, lists, h).persist(StorageLevel.DISK_ONLY)
    cost = level_costs(per, cap).collect()  # a row for each target and level
    levels = [level_for([(r["_lvl"], r["cost"]) for r in cost if r["k"] == k], each) for k in range(len(lists))]
    marks = [F.struct(F.lit(k).alias("k"), canonical(df, t).alias("v"), h.bucket(df, t).alias("_bucket")) for k, t in enumerate(lists)]
    admitted = F.filter(F.array(*[F.when(m["_bucket"] < F.lit(1 << (h.bits - level)), m) for m, level in zip(marks, levels)]), lambda e: e.isNotNull())
    rows = df.withColumn("_e", F.explode(admitted)).withColumns({"_k": F.col("_e.k"), "_v": F.col("_e.v"), "_bucket": F.col("_e._bucket"), "_pri": priority(df, row_key, seed)}).drop("_e")
    rows = bottom_t(rows.withColumn("_lvl", h.level(F.col("_bucket"))), ["_k", "_v"], cap, row_key).persist(StorageLevel.DISK_ONLY)
    out = {}
    for k, (t, level) in enumerate(zip(lists, levels)):
        mine = rows.where(F.col("_k") == k)
        named = mine.where("_slot = 1").select("_v", *t)
        counted = per.where((F.col("k") == k) & (F.col("_lvl") >= level)).select(F.col("v").alias("_value"), "n_rows", "_bucket", "_lvl")  # a target may be named k or v
        counts = counted.join(named, F.col("_value") == F.col("_v"))
        meta = Meta("+".join(t), t, list(row_key), each, cap, level, h.kind, seed, h.bits)
        out["+".join(t)] = DistinctSynopsis(mine.drop("_k", "_v").select(*df.columns, "_bucket", "_lvl", "_pri", "_slot"), full_counts(counts, t, cap), meta)
    return out
