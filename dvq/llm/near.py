"""Near-duplicate groups by a chosen-path set similarity join.

A text's set holds its distinct five-word shingles (A-Z in lower case).  Equal
sets become one class first, so copies are never compared.  Each class has a
pool of 64 minwise tokens.  In every one of 16 or more independent trees a
class walks down from the root: at a node, whose path alone decides which of
the pool's positions are asked (one, sometimes two, 1 / threshold on average in
the FIRST levels, DEEP below them), it goes to the child named by its own
minwise token there.  Nodes of up to LEAF classes are leaves; inside a leaf all
pairs are compared by their pools.  A larger node is compared with HEADS of its
classes first, in blocks.  Where all but LEAF classes hang together by then (a
group of near copies), only those others still meet the node, and it ends; else
it branches again, STEP levels at once and DEPTH in all at most.  What hangs together (a
superset of the links) is gathered, whole sets are compared, and only links of
common >= threshold * union count.  The threshold is a parameter from 0.5 to 1:
0.85 for op9, 0.8 for the pipeline's stage.  The rate, the trees and the bounds
of a leaf follow from it (``Walk``).  A pair at the threshold misses
with a probability under 1e-6, even if all its nodes go down to the deepest
level (``_miss`` adds it up over the number of equal pool positions, which all
trees share): at 0.8 with 33 trees 8e-8 after two levels, 1e-7 after four and
9e-7 after six, at 0.85 with 22 trees 4e-8, 1e-7 and 1e-6.  Pairs that are more
similar miss less.

A gathered group of up to BLOCK_ROWS classes is compared in one task.  A larger
one is first compared with LEADERS of its classes only, dealt over tasks that
each hold the leaders and BLOCK_ROWS others at most.  What hangs together by
then is one cluster; the classes outside the largest cluster, the strays, are
compared with all the group in a second round, again dealt in blocks.  So a
group of n near copies costs about n * LEADERS comparisons, not n * n, and no
link between different clusters is lost.

Cases: no words or no text: an empty set, linked with nothing; fewer than five
words: one shingle of them all; ids must cast to BIGINT; a row without id links
with nothing; repeated rows are copies of each other; rows with one id and
different texts are one document with the links of all its texts; ties do not
occur, as the smallest id names a group; very long texts are read whole; an
empty table gives an empty result; extra columns are left out of the result of
``near_groups`` and kept by ``dedup``.
"""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F

from . import kit

POOL = 64
LINKED = 0.85  # op9's threshold
LEAST_TREES = 16
FIRST, STEP, DEPTH = 2, 2, 6  # levels walked before the first count, between counts, and at most
MISS, POOL_MISS = 1e-6, 1e-7  # of a pair at the threshold: in all, and by the pools' test in a leaf
DEEP = 1.5  # positions asked at a node after the first levels: 1 / threshold would lose pairs level by level
LEAF = 200
HEADS = 8  # classes that a node over LEAF meets first
BLOCK_SHINGLES, BLOCK_ROWS = 400_000, 200
LEADERS = 4
_SEEDS = kit.mix(np.arange(1, POOL + 1, dtype=np.uint64) * np.uint64(0xA0761D6478BD642F))


@dataclass(frozen=True)
class Walk:
    """What follows from a threshold of num / den."""

    num: int
    den: int
    rates: tuple[float, ...]  # positions asked at a node of each level, on average
    trees: int
    agree: int  # equal pool positions that a pair in a leaf needs

    @staticmethod
    def of(threshold: float) -> Walk:
        t = Fraction(threshold).limit_denominator(10_000)
        if not 0.5 <= t <= 1:
            raise ValueError("the threshold is from 0.5 to 1")
        agree = max(g for g in range(POOL + 1) if sum(_equal(float(t))[:g]) <= POOL_MISS)
        rate, trees = 1 / float(t), LEAST_TREES
        rates = (rate,) * FIRST + (max(rate, DEEP),) * (DEPTH - FIRST)
        while _miss(float(t), rates, trees, agree) > MISS:
            trees += 1
        return Walk(t.numerator, t.denominator, rates, trees, agree)

    def enough(self, common, union):
        return self.den * common >= self.num * union


def _equal(similarity: float) -> list[float]:
    """Probability of each number of equal pool positions."""
    return [comb(POOL, k) * similarity**k * (1 - similarity) ** (POOL - k) for k in range(POOL + 1)]


def _miss(similarity: float, rates: tuple[float, ...], trees: int, agree: int) -> float:
    """Probability that a pair separates in all trees within the levels of these rates, or fails the pools' test."""
    out = 0.0
    for k, p in enumerate(_equal(similarity)):
        apart = 0.0
        for r in reversed(rates):
            one = 1 - k / POOL * (1 - apart)
            apart = (2 - r) * one + (r - 1) * one * one
        out += p * (1.0 if k < agree else apart**trees)
    return out


def shingle_sets(buf: np.ndarray, offs: np.ndarray, powers: kit.Powers, k: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Fingerprints of each text's distinct shingles, one text after another, and the offsets."""
    low = kit.lowered(buf)
    start, end, own = kit.words(low, offs)
    n = len(offs) - 1
    per = np.bincount(own, minlength=n)
    w = kit.Spans(low, powers).prints(start, end)
    h, who = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    with np.errstate(over="ignore"):
        if len(w) >= k:
            s = np.zeros(len(w) - k + 1, np.uint64)
            for j in range(k):
                s = s * np.uint64(0x100000001B3) + kit.mix(w[j : len(w) - k + 1 + j] + np.uint64(j))
            whole = own[: len(s)] == own[k - 1 :]
            h, who = kit.mix(s[whole]), own[: len(s)][whole]
        at = np.concatenate(([0], np.cumsum(per)))
        for i in np.flatnonzero((per > 0) & (per < k)).tolist():
            s = np.uint64(per[i])
            for x in w[at[i] : at[i + 1]]:
                s = kit.mix(np.array([s * np.uint64(0x100000001B3) + x]))[0]
            h, who = np.append(h, s), np.append(who, i)
    order = np.lexsort((h, who))
    h, who = h[order], who[order]
    first = np.ones(len(h), bool)
    first[1:] = (h[1:] != h[:-1]) | (who[1:] != who[:-1])
    h, who = h[first], who[first]
    return h, np.concatenate(([0], np.cumsum(np.bincount(who, minlength=n)))).astype(np.int64)


def _profiles(batches):
    """id, number of shingles, digest of the set, pool of minwise tokens."""
    powers = kit.Powers()
    for b in batches:
        for lo, hi, buf, offs in kit.chunks(b.column(1)):
            h, at = shingle_sets(buf, offs, powers)
            n = np.diff(at)
            some = np.flatnonzero(n > 0)
            pool = np.zeros((hi - lo, POOL), np.uint32)
            one, two = np.zeros(hi - lo, np.uint64), np.zeros(hi - lo, np.uint64)
            if len(some):
                begin = at[:-1][some]
                with np.errstate(over="ignore"):
                    one[some] = np.add.reduceat(h, begin)
                    two[some] = np.add.reduceat(kit.mix(h + np.uint64(77)), begin)
                    for j in range(POOL):
                        pool[some, j] = (np.minimum.reduceat((h ^ _SEEDS[j]) * np.uint64(0xD6E8FEB86659FD93), begin) >> np.uint64(32)).astype(np.uint32)
            names = [f"{x:016x}{y:016x}" for x, y in zip(one.tolist(), two.tolist())]
            yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), pa.array(n.astype(np.int64)), pa.array(names), pa.array([r.tobytes() for r in pool], pa.binary())], ["id", "n", "set", "pool"])


def _children(row: np.ndarray, path: np.ndarray, pool: np.ndarray, rate: float) -> tuple[np.ndarray, np.ndarray]:
    """One level down: which rows go to which child."""
    with np.errstate(over="ignore"):
        ask = (kit.mix(path + np.uint64(1)) % np.uint64(POOL)).astype(np.int64)
        twice = np.flatnonzero(kit.mix(path ^ np.uint64(0x5DEECE66D)) % np.uint64(1000) < np.uint64(round(1000 * (rate - 1))))
        more = (ask[twice] + 1 + (kit.mix(path[twice] + np.uint64(2)) % np.uint64(POOL - 1)).astype(np.int64)) % POOL
        row, path, ask = np.concatenate((row, row[twice])), np.concatenate((path, path[twice])), np.concatenate((ask, more))
        return row, kit.mix(path * np.uint64(0x9E3779B97F4A7C15) + pool[row, ask].astype(np.uint64) + (ask.astype(np.uint64) << np.uint64(40)))


def _pools(column) -> np.ndarray:
    buf, _ = kit.string_parts(column)
    return buf.view(np.uint32).reshape(-1, POOL) if len(buf) else np.zeros((0, POOL), np.uint32)


def _walk_first(batches, walk: Walk):
    for b in batches:
        if not b.num_rows:
            continue
        pool, ids = _pools(b.column(1)), b.column(0).to_numpy()
        for t in range(walk.trees):
            row = np.arange(len(ids))
            path = np.full(len(ids), kit.mix(np.array([t + 1], np.uint64))[0])
            for rate in walk.rates[:FIRST]:
                row, path = _children(row, path, pool, rate)
            yield pa.RecordBatch.from_arrays([pa.array(path.view(np.int64)), pa.array(ids[row])], ["path", "rep"])


def _walk_on(batches, rates: tuple[float, ...]):
    for b in batches:
        if b.num_rows:
            row, path, pool = np.arange(b.num_rows), b.column(0).to_numpy().view(np.uint64), _pools(b.column(2))
            for rate in rates:
                row, path = _children(row, path, pool, rate)
            yield pa.RecordBatch.from_arrays([pa.array(path.view(np.int64)), pa.array(b.column(1).to_numpy()[row])], ["path", "rep"])


def _alike(pool: np.ndarray, n: np.ndarray, one: np.ndarray, size: int, walk: Walk) -> np.ndarray:
    """Which rows look similar to one."""
    return ((pool == one).sum(axis=1) >= walk.agree) & walk.enough(np.minimum(n, size), np.maximum(n, size))


class Sets:
    """Disjoint sets of small numbers."""

    def __init__(self, n: int) -> None:
        self.up = list(range(n))

    def find(self, x: int) -> int:
        while self.up[x] != x:
            self.up[x] = self.up[self.up[x]]
            x = self.up[x]
        return x

    def join(self, x: int, y: int) -> bool:
        x, y = self.find(x), self.find(y)
        if x == y:
            return False
        self.up[max(x, y)] = min(x, y)
        return True


def _leaf_links(batches, walk: Walk):
    """In each leaf (path; rep, n, pool): links that span what looks similar."""
    for t in kit.groups(batches, 1):
        rep, n, pool = t.column(1).to_numpy(), t.column(2).to_numpy(), _pools(t.column(3))
        rep, first = np.unique(rep, return_index=True)
        if len(rep) < 2:
            continue
        n, pool = n[first], pool[first]
        sets, out = Sets(len(rep)), []
        for i in range(len(rep) - 1):
            like = np.flatnonzero(_alike(pool[i + 1 :], n[i + 1 :], pool[i], n[i], walk))
            out += [(rep[i], rep[i + 1 + j]) for j in like.tolist() if sets.join(i, i + 1 + j)]
        if out:
            a, b = zip(*out)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])


class Held:
    """The whole sets of a task's rows (id, role, text), each (id, text) once."""

    def __init__(self, table: pa.Table, powers: kit.Powers) -> None:
        ids, role, texts = table.column("node").to_numpy(), table.column("role").to_numpy(), table.column("text").combine_chunks()
        seen: dict[tuple, int] = {}
        parts, sizes, keep, k = [], [], [], 0
        for lo, hi, buf, offs in kit.chunks(texts):
            h, at = shingle_sets(buf, offs, powers)
            for i in range(hi - lo):
                own = h[at[i] : at[i + 1]]
                if seen.setdefault((int(ids[lo + i]), int(role[lo + i]), len(own), int(own.sum()) if len(own) else 0), k) == k and len(own):
                    parts.append(own)
                    sizes.append(len(own))
                    keep.append(lo + i)
                    k += 1
        self.ids, self.role, self.n = ids[keep], role[keep], np.array(sizes, np.int64)
        self.at = np.concatenate(([0], np.cumsum(self.n))).astype(np.int64)
        _, self.code = np.unique(np.concatenate(parts), return_inverse=True) if parts else (None, np.zeros(0, np.int64))
        self.codes = int(self.code.max()) + 1 if parts else 0

    def like(self, i: int, start: int, walk: Walk) -> np.ndarray:
        """Rows from start on that are linked with row i."""
        mark = np.zeros(self.codes, bool)
        mark[self.code[self.at[i] : self.at[i + 1]]] = True
        common = np.add.reduceat(mark[self.code[self.at[start] :]].astype(np.int64), self.at[start:-1] - self.at[start])
        return start + np.flatnonzero(walk.enough(common, self.n[i] + self.n[start:] - common))


ALL, MEMBER, LEADER, STRAY = 0, 1, 2, 3
LINKS = "root long, a long, b long, mask int"


def _link_rows(root, found):
    a, b = zip(*found) if found else ((), ())
    return pa.RecordBatch.from_arrays([pa.array([root] * len(a), pa.int64()), pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.nulls(len(a), pa.int32())], ["root", "a", "b", "mask"])


def _confirm(batches, walk: Walk):
    """Tasks (root, i, j; node, role, text): spanning links among whole sets, and for members which leaders (as bits) they are linked with."""
    powers = kit.Powers()
    for t in kit.groups(batches, 3):
        root, held = t.column(0)[0].as_py(), Held(t, powers)
        ids, size = held.ids, len(held.ids)
        if not size:
            continue
        names = {x: k for k, x in enumerate(dict.fromkeys(ids.tolist()))}
        own = [names[x] for x in ids.tolist()]
        sets, left, found = Sets(len(names)), len(names), []
        if (held.role == ALL).all():
            for i in range(size - 1):
                if left == 1:
                    break
                for j in held.like(i, i + 1, walk).tolist():
                    if sets.join(own[i], own[j]):
                        left -= 1
                        found.append((ids[i], ids[j]))
        elif (held.role == STRAY).any():
            for i in np.flatnonzero(held.role == STRAY).tolist():
                for j in held.like(i, 0, walk).tolist():
                    if sets.join(own[i], own[j]):
                        found.append((ids[i], ids[j]))
        else:
            lead = sorted({int(x) for x in ids[held.role == LEADER]})
            mask = dict.fromkeys(ids[held.role == MEMBER].tolist(), 0)
            for i in np.flatnonzero(held.role == LEADER).tolist():
                bit = 1 << lead.index(int(ids[i]))
                for j in held.like(i, 0, walk).tolist():
                    if held.role[j] == MEMBER:
                        mask[int(ids[j])] |= bit
                        if sets.join(own[i], own[j]):
                            found.append((ids[i], ids[j]))
            n = len(mask)
            yield pa.RecordBatch.from_arrays([pa.array([root] * n, pa.int64()), pa.array(list(mask), pa.int64()), pa.nulls(n, pa.int64()), pa.array(list(mask.values()), pa.int32())], ["root", "a", "b", "mask"])
        if found:
            yield _link_rows(root, found)


def _outside(masks: list[int], rows: list[int], leaders: int) -> list[bool]:
    """Which masks are outside the largest cluster; rows have a mask each."""
    sets = Sets(leaders)
    for m in masks:
        bits = [k for k in range(leaders) if m >> k & 1]
        for k in bits[1:]:
            sets.join(bits[0], k)
    place = [sets.find((m & -m).bit_length() - 1) if m else -1 for m in masks]
    weight = {p: sum(r for q, r in zip(place, rows) if q == p) for p in place if p >= 0}
    best = max(weight, key=lambda p: (weight[p], -p)) if weight else None
    return [p != best or p < 0 for p in place]


def _largest(batches):
    """Groups (root; mask, rows), 2 ** LEADERS rows at most each: the masks outside the largest cluster."""
    for t in kit.groups(batches, 1):
        root, masks, rows = t.column(0)[0].as_py(), t.column(1).to_pylist(), t.column(2).to_pylist()
        out = [m for m, apart in zip(masks, _outside(masks, rows, LEADERS)) if apart]
        if out:
            yield pa.RecordBatch.from_arrays([pa.array([root] * len(out), pa.int64()), pa.array(out, pa.int32())], ["root", "mask"])


def _head_marks(batches, walk: Walk):
    """Blocks of wide nodes (path, k; rep, n, pool, role): which heads each member looks like (as bits), and links that span them."""
    for t in kit.groups(batches, 2):
        path, rep, n, pool, role = t.column(0)[0].as_py(), t.column(2).to_numpy(), t.column(3).to_numpy(), _pools(t.column(4)), t.column(5).to_numpy()
        own, heads = np.flatnonzero(role == MEMBER), np.flatnonzero(role == LEADER)
        heads = heads[np.argsort(rep[heads])]  # the same bits in all blocks
        mask, to = np.zeros(len(own), np.int32), np.full(len(own), -1)
        sets, found = Sets(len(heads)), []
        for k, i in enumerate(heads.tolist()):
            like = _alike(pool[own], n[own], pool[i], n[i], walk)
            for q in np.unique(to[like & (to >= 0)]).tolist():
                if sets.join(q, k):
                    found.append((rep[heads[q]], rep[i]))
            to[like & (to < 0)] = k
            mask[like] |= np.int32(1 << k)
        found += [(x, y) for x, y in zip(rep[heads[to[to >= 0]]].tolist(), rep[own[to >= 0]].tolist()) if x != y]
        m = len(own)
        yield pa.RecordBatch.from_arrays([pa.array([path] * m, pa.int64()), pa.array(rep[own]), pa.nulls(m, pa.int64()), pa.array(mask)], ["root", "a", "b", "mask"])
        if found:
            yield _link_rows(path, found)


def _split(batches):
    """Wide nodes (root; mask, rows), 2 ** HEADS rows at most each: the masks outside the largest cluster, and how many classes these and all are."""
    for t in kit.groups(batches, 1):
        root, masks, rows = t.column(0)[0].as_py(), t.column(1).to_pylist(), t.column(2).to_pylist()
        apart, n = _outside(masks, rows, HEADS), len(masks)
        others = sum(r for r, x in zip(rows, apart) if x)
        yield pa.RecordBatch.from_arrays(
            [pa.array([f"{root} {m}" for m in masks]), pa.array(rows, pa.int64()), pa.array(apart), pa.array([others] * n, pa.int64()), pa.array([sum(rows)] * n, pa.int64())],
            ["name", "rows", "apart", "others", "m"],
        )


def _other_links(batches, walk: Walk):
    """Blocks of wide nodes (path, k; rep, n, pool, role): spanning links of strays with members."""
    for t in kit.groups(batches, 2):
        rep, n, pool, role = t.column(2).to_numpy(), t.column(3).to_numpy(), _pools(t.column(4)), t.column(5).to_numpy()
        own = np.flatnonzero(role == MEMBER)
        names = {x: k for k, x in enumerate(dict.fromkeys(rep.tolist()))}
        sets, out = Sets(len(names)), []
        for i in np.flatnonzero(role == STRAY).tolist():
            for j in own[_alike(pool[own], n[own], pool[i], n[i], walk)].tolist():
                if sets.join(names[int(rep[i])], names[int(rep[j])]):
                    out.append((rep[i], rep[j]))
        if out:
            a, b = zip(*out)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])


def _wide_nodes(wide: DataFrame, pools: DataFrame, walk: Walk) -> tuple[DataFrame, DataFrame]:
    """Nodes over LEAF (path, rep, m): links (a, b), and the rows (path, rep) of those that are not done with them.

    Blocks have LEAF classes, so that HEADS and up to LEAF strays cost a class no
    more than a leaf does.
    """
    zero, blocks = F.lit(0), F.ceil(F.col("m") / LEAF).cast("int")
    block = F.pmod(F.xxhash64(F.lit("block"), "rep"), blocks).cast("int").alias("k")
    every = F.explode(F.sequence(zero, blocks - 1)).alias("k")

    def dealt(*parts: DataFrame) -> DataFrame:
        rows = parts[0].unionByName(parts[1])
        return rows.join(pools, "rep").select("path", "k", "rep", "n", "pool", "role").repartition("path", "k").sortWithinPartitions("path", "k")

    heads = wide.withColumn("_at", F.row_number().over(Window.partitionBy("path").orderBy(F.xxhash64("path", "rep"), "rep"))).where(F.col("_at") <= HEADS)
    rows = dealt(wide.select("path", block, "rep", F.lit(MEMBER).alias("role")), heads.select("path", every, "rep", F.lit(LEADER).alias("role")))
    marks = kit.stored(rows.mapInArrow(lambda batches: _head_marks(batches, walk), LINKS), "marks")
    masks = marks.where("mask is not null")
    kinds = masks.groupBy("root", "mask").agg(F.count(F.lit(1)).alias("rows")).repartition("root").sortWithinPartitions("root")
    kinds = kit.stored(kinds.mapInArrow(_split, "name string, rows long, apart boolean, others long, m long"), "kinds")
    masks = masks.select(F.col("root").alias("path"), F.col("a").alias("rep"), F.concat_ws(" ", "root", "mask").alias("name"))
    split = kit.stored(kit.hot_join(masks, kinds, "name", "rows", ["rep"]).select("path", "rep", "apart", "others", "m"), "split")
    few = split.where((F.col("others") > 0) & (F.col("others") <= LEAF))
    rows = dealt(few.select("path", block, "rep", F.lit(MEMBER).alias("role")), few.where("apart").select("path", every, "rep", F.lit(STRAY).alias("role")))
    found = rows.mapInArrow(lambda batches: _other_links(batches, walk), "a long, b long")
    return marks.where("b is not null").select("a", "b").unionByName(found), split.where(F.col("others") > LEAF).select("path", "rep")


def near_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = LINKED) -> DataFrame:
    """doc id, n_shingles and component_id (the smallest id that links reach)."""
    spark, walk = docs.sparkSession, Walk.of(threshold)
    docs = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    rows = kit.stored(docs.mapInArrow(_profiles, "id long, n long, set string, pool binary"), "profiles")
    named = rows.where((F.col("n") > 0) & F.col("id").isNotNull())
    classes = kit.stored(named.groupBy("set", "n").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("rows"), F.min("pool").alias("pool")), "classes")
    level = classes.select("rep", "pool").mapInArrow(lambda batches: _walk_first(batches, walk), "path long, rep long")
    links = None
    for depth in range(FIRST, DEPTH + 1, STEP):
        level = kit.stored(level, "level")
        # Most nodes hold one class and end here; the size of the others is their join weight.
        nodes = kit.stored(level.groupBy("path").agg(F.count(F.lit(1)).alias("m"), F.min("rep").alias("least")).where("m > 1"), "nodes")
        busy = kit.hot_join(level, nodes, "path", "m", ["rep"]).where("m is not null")
        pools = classes.select("rep", "n", "pool")
        leaf = busy.where(F.col("m") <= LEAF).join(pools, "rep").select("path", "rep", "n", "pool").repartition("path").sortWithinPartitions("path")
        found = leaf.mapInArrow(lambda batches: _leaf_links(batches, walk), "a long, b long")
        wide = kit.stored(busy.where(F.col("m") > LEAF), "wide")
        ends = wide.isEmpty()
        if not ends:
            more, wide = _wide_nodes(wide, pools, walk)
            found = found.unionByName(more)
        if depth == DEPTH:  # what still is together after so many shared tokens is gathered as it is
            left = kit.hot_join(wide.select("path", "rep"), nodes, "path", "m", ["rep"])
            found = found.unionByName(left.where("rep != least").select(F.col("least").alias("a"), F.col("rep").alias("b")))
        found = kit.stored(found.distinct(), "found")
        links = found if links is None else links.unionByName(found)
        if depth < DEPTH:
            if ends or wide.isEmpty():
                break
            level = wide.join(pools, "rep").select("path", "rep", "pool").mapInArrow(lambda batches, rates=walk.rates[depth : depth + STEP]: _walk_on(batches, rates), "path long, rep long").distinct()
    maybe = kit.components(links)
    maybe = kit.stored(maybe.join(classes.select(F.col("rep").alias("node"), "n"), "node"), "maybe")
    total = maybe.groupBy("root").agg(F.sum("n").alias("s"), F.count(F.lit(1)).alias("c"))
    total = kit.stored(total.withColumn("blocks", F.greatest(F.ceil(F.col("s") / BLOCK_SHINGLES), F.ceil(F.col("c") / BLOCK_ROWS), F.lit(1)).cast("int")), "blocks")
    placed = kit.stored(kit.hot_join(maybe, total, "root", "c", ["node"]).select("node", "root", "blocks", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int").alias("k")), "placed")
    texts = docs.where(F.col("id").isNotNull()).withColumn("h", F.xxhash64("id"))
    bits = kit.filter_bits_for(rows.count(), 1 << 22)

    def compared(tasks: DataFrame) -> DataFrame:
        """Links of tasks (root, i, j, node, role)."""
        wanted = spark.sparkContext.broadcast(kit.BitFilter.of(tasks.select(F.xxhash64("node").alias("h")).distinct(), bits))

        def only_wanted(batches):
            for b in batches:
                m = wanted.value.hits(b.column(2).to_numpy().view(np.uint64))
                if m.any():
                    x = b.filter(pa.array(m))
                    yield pa.RecordBatch.from_arrays(x.columns[:2], ["id", "text"])

        picked = texts.mapInArrow(only_wanted, "id long, text string")
        rows = picked.join(tasks, picked["id"] == tasks["node"]).select("root", "i", "j", "node", "role", "text").repartition("root", "i", "j").sortWithinPartitions("root", "i", "j")
        return kit.stored(rows.mapInArrow(lambda batches: _confirm(batches, walk), LINKS), "links")

    zero, task = F.lit(0), lambda df, i, j, role: df.select("root", i.cast("int").alias("i"), j.cast("int").alias("j"), "node", F.lit(role).alias("role"))
    small, large = placed.where("blocks = 1"), placed.where("blocks > 1")
    first = large.withColumn("_at", F.row_number().over(Window.partitionBy("root").orderBy(F.xxhash64("node"), "node"))).where(F.col("_at") <= LEADERS)
    leaders = first.withColumn("j", F.explode(F.sequence(zero, F.col("blocks") - 1)))
    links = compared(kit.stored(task(small, zero, zero, ALL).unionByName(task(large, zero, F.col("k"), MEMBER)).unionByName(task(leaders, zero, F.col("j"), LEADER)), "tasks"))
    masks = links.where("mask is not null")
    apart = masks.groupBy("root", "mask").agg(F.count(F.lit(1)).alias("rows")).repartition("root").sortWithinPartitions("root").mapInArrow(_largest, "root long, mask int")
    apart = kit.stored(apart.select(F.concat_ws(" ", "root", "mask").alias("name"), F.lit(1).cast("long").alias("one")), "apart")
    pairs = links.where("b is not null").select("a", "b")
    if not apart.isEmpty():
        strays = masks.select(F.col("a").alias("node"), "root", F.concat_ws(" ", "root", "mask").alias("name")).join(apart, "name", "left_semi").select("node", "root")
        number = strays.groupBy("root").agg(F.ceil(F.count(F.lit(1)) / BLOCK_ROWS).cast("int").alias("parts"), F.count(F.lit(1)).alias("w"))
        number = kit.stored(number.join(large.groupBy("root").agg(F.first("blocks").alias("blocks"), F.count(F.lit(1)).alias("rows")), "root"), "strays")
        sent = kit.hot_join(strays, number, "root", "w", ["node"]).withColumn("i", F.pmod(F.xxhash64(F.lit("stray"), "node"), F.col("parts"))).withColumn("j", F.explode(F.sequence(zero, F.col("blocks") - 1)))
        met = kit.hot_join(large.select("node", "root", "k"), number.select("root", "parts", "rows"), "root", "rows", ["node"]).where("parts is not null").withColumn("i", F.explode(F.sequence(zero, F.col("parts") - 1)))
        more = compared(kit.stored(task(sent, F.col("i"), F.col("j"), STRAY).unionByName(task(met, F.col("i"), F.col("k"), MEMBER)), "tasks"))
        pairs = pairs.unionByName(more.where("b is not null").select("a", "b"))
    roots = kit.components(pairs)
    named_classes = kit.stored(classes.select("set", "n", "rep", "rows").join(roots, classes["rep"] == roots["node"], "left").select("set", F.coalesce("root", "rep").alias("component_id"), "rows"), "named")
    placed = kit.hot_join(rows.select("id", "n", "set"), named_classes, "set", "rows", ["id"])
    return placed.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("id")).alias("component_id"))


def dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = LINKED) -> DataFrame:
    """docs without the documents that a smaller id of their group stands for."""
    out = near_groups(docs, id_col, text_col, threshold).where(F.col(id_col) != F.col("component_id")).select(F.col(id_col).alias("_gone")).distinct()
    return docs.join(out, docs[id_col].cast("long") == out["_gone"], "left_anti")


def near_dedup(spark, sf_dir: str) -> DataFrame:
    """op9 over whole texts of documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return near_groups(docs, threshold=LINKED).withColumn("kept", F.col("doc_id") == F.col("component_id"))


def oracle() -> str:
    """All pairs that share a shingle; for small tables."""
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    return rf"""
WITH RECURSIVE cut AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), '{upper}', '{lower}'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents
), shingles AS (
  SELECT DISTINCT doc_id, array_to_string(w[i : i + 4], ' ') AS s
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 3, 2))) AS i FROM cut WHERE len(w) > 0)
), sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id
), common AS (
  SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM shingles x JOIN shingles y ON x.s = y.s AND x.doc_id < y.doc_id GROUP BY ALL
), links AS (
  SELECT a, b FROM common JOIN sizes x ON x.doc_id = a JOIN sizes y ON y.doc_id = b WHERE 100 * c >= 85 * (x.n + y.n - c)
), ways AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links
), reach(a, b) AS (SELECT DISTINCT a, a FROM ways UNION SELECT r.a, l.b FROM reach r JOIN ways l ON r.b = l.a
), least_of AS (SELECT a AS doc_id, min(b) AS component_id FROM reach GROUP BY a)
SELECT doc_id, coalesce(n, 0) AS n_shingles, coalesce(component_id, doc_id) AS component_id, coalesce(component_id, doc_id) = doc_id AS kept
FROM documents LEFT JOIN sizes USING (doc_id) LEFT JOIN least_of USING (doc_id)
"""
