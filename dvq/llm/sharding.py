"""Fixed-capacity sharding by best-fit-decreasing bin packing.

Documents with equal texts form an indivisible group, so that copies always
share a shard.  Groups sorted by size enter the bin with the least remaining
room that still holds them, found in a balanced tree; a group that fits nowhere
enters the bin with most room, or a new bin where their number is open.

Groups of one size are packed at once: the tightest bin stays the tightest while
it takes equal items, so it takes as many as fit, which is what packing them one
by one gives.  So the packing needs a row for each distinct group size only, not
for each group.  Distinct sizes add up to the table's bytes at most, so there
are fewer than the root of twice the bytes of them (14 million at 100 TB, far
fewer in practice); that many pairs of numbers reach the driver at most, as many
come back, and which group of a size goes to which bin follows from its rank
among them, counted in hashed blocks.  Bins are MAX_BINS at most; a capacity
that needs more is an error.

Cases: a null or empty text has size 1, and all of them are one group; repeated
rows are members of one group; equal group sizes are dealt by digest, equal
places by document id; very long texts are items like others, and one above the
capacity has a bin for itself; an empty table gives an empty result; columns of
the caller are kept and clash with nothing, as added names are unique.
"""

from __future__ import annotations

from bisect import bisect_left, insort
from heapq import heapify, heapreplace

from pyspark.sql import Column, DataFrame, functions as F
from pyspark.sql.window import Window

from .kit import hot_join, stored, taken_name

MAX_BINS = 20_000_000
BLOCK_ROWS = 50_000  # rows that one task numbers, on average
BLOCKS = 1 << 16


class RoomTree:
    """Bins ordered by remaining room: a balanced search tree as a list of sorted runs."""

    RUN = 512

    def __init__(self) -> None:
        self.runs: list[list[tuple[int, int]]] = [[]]

    def add(self, room: int, name: int) -> None:
        k = self._run_of((room, name))
        insort(self.runs[k], (room, name))
        if len(self.runs[k]) > 2 * self.RUN:
            run = self.runs[k]
            self.runs[k : k + 1] = [run[: self.RUN], run[self.RUN :]]

    def _run_of(self, key: tuple[int, int]) -> int:
        lo, hi = 0, len(self.runs) - 1
        while lo < hi:
            mid = (lo + hi) // 2
            if self.runs[mid] and self.runs[mid][-1] >= key:
                hi = mid
            else:
                lo = mid + 1
        return lo

    def _drop(self, k: int, i: int) -> tuple[int, int]:
        got = self.runs[k].pop(i)
        if not self.runs[k] and len(self.runs) > 1:
            self.runs.pop(k)
        return got

    def tightest(self, need: int) -> tuple[int, int] | None:
        """Take out the bin with the least room of at least need."""
        k = self._run_of((need, -1))
        i = bisect_left(self.runs[k], (need, -1))
        return self._drop(k, i) if i < len(self.runs[k]) else None

    def roomiest(self) -> tuple[int, int] | None:
        k = len(self.runs) - 1
        return self._drop(k, len(self.runs[k]) - 1) if self.runs[k] else None


Run = tuple[int, int, int, int]  # first rank, rank behind the last, first bin, items in each bin


def pack_classes(classes: list[tuple[int, int]], capacity: int, bins: int | None = None) -> dict[int, list[Run]]:
    """(size, number of items) to the bins of the items of that size, by rank.

    With bins, that many are open from the start and none is added.
    """
    tree, opened, out = RoomTree(), bins or 0, {}
    for k in range(opened):
        tree.add(capacity, k)
    for size, n in sorted(classes, reverse=True):
        runs, at = [], 0
        while at < n:
            got = tree.tightest(size)
            if got is not None:
                take = min(n - at, got[0] // size)
                tree.add(got[0] - take * size, got[1])
                runs.append((at, at + take, got[1], take))
                at += take
            elif bins is None:
                per = max(1, capacity // size)
                new = -(-(n - at) // per)
                if opened + new > MAX_BINS:
                    raise ValueError(f"a capacity of {capacity} needs over {MAX_BINS} shards")
                runs.append((at, n, opened, per))
                for k in range(new):
                    held = min(per, n - at - k * per)
                    tree.add(max(capacity, size) - held * size, opened + k)
                opened, at = opened + new, n
            else:
                runs += _level(tree, size, at, n, bins)
                at = n
        out[size] = runs
    return out


def _level(tree: RoomTree, size: int, at: int, n: int, bins: int) -> list[Run]:
    """Items that fit nowhere: each enters the bin with most room; equal steps are taken at once."""
    rooms = []
    while (got := tree.roomiest()) is not None:
        rooms.append((-got[0], got[1]))
    heapify(rooms)
    runs = []
    while at < n:
        if max(rooms)[0] - rooms[0][0] <= size and n - at >= bins:
            each = (n - at) // bins  # a whole round each time
            runs += [(at + k * each, at + (k + 1) * each, b, each) for k, (_, b) in enumerate(rooms)]
            rooms = [(r + each * size, b) for r, b in rooms]
            at += each * bins
            heapify(rooms)
            continue
        room, b = rooms[0]
        rest = min(rooms[1:])[0] if bins > 1 else room
        take = min(n - at, max(1, (rest - room) // size) if bins > 1 else n - at)
        heapreplace(rooms, (room + take * size, b))
        runs.append((at, at + take, b, take))
        at += take
    for r, b in rooms:
        tree.add(-r, b)
    return runs


def best_fit_decreasing(sizes: dict[object, int], capacity: int, bins: int | None = None) -> dict[object, int]:
    """Bin of each item; of equal sizes, the lesser names come first."""
    by: dict[int, list] = {}
    for item, size in sorted(sizes.items(), key=lambda x: str(x[0])):
        by.setdefault(size, []).append(item)
    out = {}
    for size, runs in pack_classes([(s, len(v)) for s, v in by.items()], capacity, bins).items():
        for lo, hi, first, per in runs:
            for rank in range(lo, hi):
                out[by[size][rank]] = first + (rank - lo) // per
    return out


def ranked(df: DataFrame, rows: int, keys: list[str], order: list[Column], mix: list[Column], rank: str) -> DataFrame:
    """Gapless numbers from 0 within each key, in hashed blocks that are numbered apart and shifted by the rows before them.

    rows: about how many there are.  A key of many rows is numbered by many tasks; nothing reaches the driver.
    """
    block, base, at, *names = taken_name(df, "_block", "_base", "_at", *[f"_key{i}" for i in range(len(keys))])
    per = max(1, min(BLOCKS, rows // BLOCK_ROWS))
    df = df.withColumn(block, F.pmod(F.xxhash64(*mix), F.lit(per)).cast("int"))
    counts = df.groupBy(*[F.col(k).alias(n) for k, n in zip(keys, names)], F.col(block).alias(at)).agg(F.count(F.lit(1)).alias("n"))
    shift = counts.select(*names, at, (F.sum("n").over(Window.partitionBy(*names).orderBy(at)) - F.col("n")).alias(base))
    own = F.row_number().over(Window.partitionBy(*keys, block).orderBy(*order)).cast("long") - 1
    same = F.col(block) == F.col(at)
    for k, n in zip(keys, names):
        same = same & (F.col(k) == F.col(n))
    return df.withColumn(rank, own).join(shift, same).withColumn(rank, F.col(rank) + F.col(base)).drop(block, base, at, *names)


def assign(docs: DataFrame, shards: int | None = 8, capacity: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with size, shard and slot.

    shards: that many bins of equal capacity.  shards=None: as few bins of the
    given capacity as best-fit-decreasing needs.
    """
    if shards is None and not capacity:
        raise ValueError("give a number of shards or a capacity")
    spark = docs.sparkSession
    size, digest, shard, slot, copies = taken_name(docs, "size", "_digest", "shard", "slot", "_copies")
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    sized = docs.withColumns({size: (F.octet_length(text) + 1).cast("long"), digest: F.unhex(F.sha2(text, 256))})
    groups = sized.groupBy(F.col(digest).alias("g")).agg(F.sum(size).alias("w"), F.count(F.lit(1)).alias("copies"))
    groups = stored(groups, "groups")
    classes = [(r["w"], r["n"]) for r in groups.groupBy("w").agg(F.count(F.lit(1)).alias("n")).collect()]  # distinct sizes: see above
    total = sum(w * n for w, n in classes)
    room = max(1, capacity or -(-total // shards)) if shards else capacity
    packed = pack_classes(classes, room, shards)
    whole = [(w, runs[0][2]) for w, runs in packed.items() if len(runs) == 1 and runs[0][1] <= runs[0][3]]
    dealt = [(w, *run) for w, runs in packed.items() if len(runs) > 1 or runs[0][1] > runs[0][3] for run in runs]
    one = groups.join(spark.createDataFrame(whole, "w long, bin int"), "w").select("g", "copies", "bin")
    if dealt:
        table = spark.createDataFrame(dealt, "w long, lo long, hi long, first int, per long")
        table = table.groupBy("w").agg(F.collect_list(F.struct("lo", "hi", "first", "per")).alias("runs"))
        split = ranked(groups.join(table.select("w"), "w", "left_semi"), groups.count(), ["w"], [F.col("g")], [F.col("g")], "rank").join(table, "w")
        run = F.filter("runs", lambda r: (F.col("rank") >= r["lo"]) & (F.col("rank") < r["hi"]))[0]
        split = split.withColumn("run", run).withColumn("bin", (F.col("run.first") + F.floor((F.col("rank") - F.col("run.lo")) / F.col("run.per"))).cast("int"))
        one = one.unionByName(split.select("g", "copies", "bin"))
    places = stored(one.select(F.col("g").alias(digest), F.col("copies").alias(copies), F.col("bin").alias(shard)), "places")
    put = hot_join(sized, places, digest, copies, [id_col]).drop(copies)
    order = [F.col(id_col).asc_nulls_first(), F.col(digest)]
    return ranked(put, docs.count(), [shard], order, [F.col(id_col), F.col(digest)], slot).select(*docs.columns, size, shard, slot)


def write_shards(docs: DataFrame, path: str, **options) -> None:
    """One folder for each shard, rows in slot order within a file."""
    *_, shard, slot = taken_name(docs, "size", "_digest", "shard", "slot")
    assign(docs, **options).repartition(shard).sortWithinPartitions(shard, slot).write.partitionBy(shard).parquet(path)


def sharding(spark, sf_dir: str) -> DataFrame:
    """op10: law `bytes` over eight shards."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    text = F.coalesce("text", F.lit(""))
    light = docs.select("doc_id", "text", F.crc32(text.cast("binary")).cast("long").alias("text_crc32"))
    out = assign(light, 8)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), F.col("shard").cast("int").alias("shard"), "slot", F.lit(None).cast("int").alias("grown_shard"))
