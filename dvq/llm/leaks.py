"""Benchmark decontamination by latent semantic retrieval.

Passages are windows of WINDOW words.  A randomised decomposition of the
corpus's TF-IDF matrix (words hashed to FEATURES columns) gives a latent space
of RANK dimensions: one scan of all passages adds up document frequencies and
the product of the count matrix's Gram matrix with a random matrix, both of a
fixed size; the inverse frequencies and the eigenvectors then come from these
sums alone, since the random matrix may be rescaled afterwards.  The second
scan maps every passage into that space and takes the items above a cosine
bound as candidates.  A candidate is confirmed where idf-weighted words, then
the longest common subsequence of words, then the item's answer (its last
sentence, or the answer column) are found near the passage.

Items are searched against all rows in blocks, each of ITEM_TEXT bytes of text,
which is what bounds a broadcast: words and weights are held as sorted pairs of
item and word, some MEMORY_RATE bytes for each byte of text.  Items need one word
at least; items of under eight words must occur whole.

Cases: null or empty texts match nothing; ids must cast to BIGINT; a null
document id stays null; items without an id or a word are left out; repeated rows
are each reported, repeated items under each of their ids; ties between places
of one item go to the first with the best share; empty tables give an empty
result; extra columns stay out of ``search`` and are kept by ``decontaminate``;
very long texts are searched window by window, whole.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from . import kit

WINDOW, STRIDE = 32, 16
FEATURES, RANK = 1 << 13, 32
SKIPPED = 6  # strongest directions (half of all at most), which tell languages and styles apart rather than passages
ITEM_TEXT, MEMORY_RATE = 16 << 20, 15
VECTORS = 4096  # passages and item vectors multiplied at once
CANDIDATES = 4_000  # looked up at once
COSINE = 0.45  # of the cosine that a cut-out of the item would have
WORD_SHARE, LCS_SHARE, ANSWER_SHARE = 0.5, 0.6, 0.5
BLOCKS = 64


def tokens(buf: np.ndarray, offs: np.ndarray, powers: kit.Powers) -> tuple[np.ndarray, np.ndarray]:
    """Fingerprints of runs of letters and digits (A-Z in lower case) and each text's first token."""
    low = kit.lowered(buf)
    solid = (low >= 128) | ((low >= 97) & (low <= 122)) | ((low >= 48) & (low <= 57))
    edge = np.zeros(len(low) + 1, bool)
    edge[offs] = True
    before = np.concatenate(([False], solid))[:-1]
    after = np.concatenate((solid, [False]))[1:]
    start = np.flatnonzero(solid & (~before | edge[:-1]))
    end = np.flatnonzero(solid & (~after | edge[1:])) + 1
    return kit.Spans(low, powers).prints(start, end), np.searchsorted(start, offs)


def random_matrix(seed: int = 5) -> np.ndarray:
    return np.random.default_rng(seed).standard_normal((FEATURES, RANK)).astype(np.float32)


def _windows(first: np.ndarray, stride: int) -> tuple[np.ndarray, np.ndarray]:
    """Start and end token of each passage; the last one of a text reaches its end."""
    n = np.diff(first)
    per = np.maximum(1, -(-(n - WINDOW) // stride) + 1) * (n > 0)
    own = np.repeat(np.arange(len(n)), per)
    k = np.arange(len(own)) - np.repeat(np.cumsum(per) - per, per)
    start = first[own] + k * stride
    return start, np.minimum(start + WINDOW, first[own + 1])


def _cells(f: np.ndarray, start: np.ndarray, end: np.ndarray, width: int) -> np.ndarray:
    """A row of features for each window, filled up with FEATURES."""
    at = start[:, None] + np.arange(width)
    return np.where(at < end[:, None], f[np.minimum(at, len(f) - 1)], np.uint16(FEATURES))


def _sums(batches):
    """Document frequencies and Gram products of the task's passages, by block of features."""
    omega, powers = np.vstack((random_matrix(), np.zeros((1, RANK), np.float32))), kit.Powers()
    df, gram = np.zeros(FEATURES), np.zeros((FEATURES, RANK))
    n = 0
    for b in batches:
        for _, _, buf, offs in kit.chunks(b.column(0)):
            h, first = tokens(buf, offs, powers)
            if not len(h):
                continue
            f = (h % np.uint64(FEATURES)).astype(np.uint16)
            start, end = _windows(first, WINDOW)  # side by side: every word counts once
            cells = _cells(f, start, end, WINDOW)
            y = omega[cells].sum(axis=1)
            flat = cells.ravel()
            for k in range(RANK):
                gram[:, k] += np.bincount(flat, np.repeat(y[:, k], WINDOW), FEATURES + 1)[:FEATURES]
            cells.sort(axis=1)
            fresh = np.ones(cells.shape, bool)
            fresh[:, 1:] = cells[:, 1:] != cells[:, :-1]
            df += np.bincount(cells[fresh], minlength=FEATURES + 1)[:FEATURES]
            n += len(start)
    if n:
        size = FEATURES // BLOCKS
        for k in range(BLOCKS):
            part = slice(k * size, (k + 1) * size)
            yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([n], pa.int64()), pa.array([df[part].tobytes()], pa.binary()), pa.array([gram[part].tobytes()], pa.binary())], ["block", "n", "df", "gram"])


def _add(batches):
    """Adds up the rows of each block, one after another."""
    sums: dict[int, list] = {}
    for b in batches:
        for k, n, df, gram in zip(*(c.to_pylist() for c in b.columns)):
            s = sums.setdefault(k, [0, 0.0, 0.0])
            s[0] += n
            s[1] = s[1] + np.frombuffer(df)
            s[2] = s[2] + np.frombuffer(gram)
    for k, (n, df, gram) in sums.items():
        yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([n], pa.int64()), pa.array([df.tobytes()], pa.binary()), pa.array([gram.tobytes()], pa.binary())], ["block", "n", "df", "gram"])


class Space:
    """idf of each feature and its place in the latent space."""

    def __init__(self, idf: np.ndarray, base: np.ndarray) -> None:
        self.idf, self.base = idf.astype(np.float32), np.vstack((base, np.zeros((1, base.shape[1])))).astype(np.float32)

    @staticmethod
    def of(n: int, df: np.ndarray, gram: np.ndarray) -> "Space":
        idf = np.log((n + 1) / (df + 1)) + 0.1
        # The test matrix of the weighted Gram matrix is the random one divided by idf; their product is symmetric.
        side = idf[:, None] * gram
        core = random_matrix().astype(float).T @ gram
        value, vector = np.linalg.eigh((core + core.T) / 2)
        ok = value > max(value.max(), 1e-12) * 1e-9 if len(value) else value > 0
        u, s, _ = np.linalg.svd(side @ (vector[:, ok] / np.sqrt(value[ok])), full_matrices=False)
        good = s > (s.max() if len(s) else 0) * 1e-6
        good[: min(SKIPPED, int(good.sum()) // 2)] = False
        return Space(idf, idf[:, None] * u[:, good] / s[good])  # a count row times this is the folded-in row

    def place(self, f: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Start and end token of each passage of the texts, and its unit vector."""
        start, end = _windows(first, STRIDE)
        if not len(start):
            return start, end, np.zeros((0, self.base.shape[1]), np.float32)
        # Sums of blocks of STRIDE words; a passage is two neighbouring blocks of one text.
        n = np.diff(first)
        per = -(-n // STRIDE)
        own = np.repeat(np.arange(len(n)), per)
        k = np.arange(len(own)) - np.repeat(np.cumsum(per) - per, per)
        at = first[own] + k * STRIDE
        sums = self.base[_cells(f, at, np.minimum(at + STRIDE, first[own + 1]), STRIDE)].sum(axis=1)
        lead = np.searchsorted(at, start)
        z = sums[lead]
        two = np.flatnonzero(end > start + STRIDE)
        z[two] += sums[lead[two] + 1]
        return start, end, z / np.maximum(np.linalg.norm(z, axis=1, keepdims=True), 1e-12)


def latent_space(docs: DataFrame, text_col: str = "text") -> Space:
    sums = docs.select(F.col(text_col).cast("string")).mapInArrow(_sums, "block int, n long, df binary, gram binary")
    rows = sums.repartition(BLOCKS, "block").mapInArrow(_add, "block int, n long, df binary, gram binary").collect()  # BLOCKS rows
    size = FEATURES // BLOCKS
    df, gram, n = np.zeros(FEATURES), np.zeros((FEATURES, RANK)), 0
    for r in rows:
        part = slice(r["block"] * size, (r["block"] + 1) * size)
        df[part] += np.frombuffer(r["df"])
        gram[part] += np.frombuffer(r["gram"]).reshape(size, RANK)
        n = max(n, r["n"])
    return Space.of(n, df, gram)


def common_length(a: list[int], b: list[int]) -> int:
    """Length of the longest common subsequence, a row of bits for each element of b."""
    where: dict[int, int] = {}
    for i, x in enumerate(a):
        where[x] = where.get(x, 0) | (1 << i)
    row, full = (1 << len(a)) - 1, (1 << len(a)) - 1
    for x in b:
        m = where.get(x)
        if m:
            hit = row & m
            row = ((row + hit) | (row - hit)) & full
    return len(a) - row.bit_count()


class Items:
    """A block of items: tokens, answers, vectors and word weights."""

    def __init__(self, space: Space, rows: list[tuple]) -> None:
        powers = kit.Powers()
        self.ids, found, answers = [], [], []
        for key, text, answer in rows:
            enc = lambda s: tokens(np.frombuffer((s or "").encode(), np.uint8), np.array([0, len((s or "").encode())]), powers)[0]
            t = enc(text)
            if not len(t):
                continue
            if answer is None:
                parts = [p for p in (text or "").replace("\n", " ").split(". ") if p.strip(" .")]
                answer = parts[-1] if len(parts) > 1 else ""
            self.ids.append(key)
            found.append(t)
            answers.append(enc(answer))
        self.sizes = np.array([len(t) for t in found], np.int64)
        self.words = np.unique(np.concatenate(found)) if found else np.zeros(0, np.uint64)
        code = lambda t: np.searchsorted(self.words, t).astype(np.int32)
        self.codes = [code(t) for t in found]
        last = max(len(self.words) - 1, 0)
        self.answers = [np.where(self.words[np.minimum(code(a), last)] == a, code(a), -2).astype(np.int32) for a in answers]
        # Words that an eighth of all passages hold tell nothing; the share is taken over the others.
        weight = np.maximum(space.idf[(self.words % np.uint64(FEATURES)).astype(np.int64)] - 2, 0) if len(self.words) else np.zeros(0)
        self.top = np.append(weight, 0).astype(np.float32)  # the last place is for other words
        # Pairs of item and word, in order.
        self.own = [np.unique(c) for c in self.codes]
        self.pairs = np.concatenate([np.int64(i) * len(self.top) + c for i, c in enumerate(self.own)]) if found else np.zeros(0, np.int64)
        self.total = np.array([self.top[c].sum() for c in self.own], np.float32)
        # A table of 8 to 16 places for each pair tells most other pairs apart without a search.
        bits = max(10, (8 * len(self.pairs)).bit_length())
        salt = lambda n, seed: (kit.mix(np.arange(n, dtype=np.uint64) + np.uint64(seed)) >> np.uint64(32)).astype(np.uint32)
        self.shift, self.item_salt, self.word_salt = np.uint32(max(0, 32 - bits)), salt(len(found), 1 << 40), salt(len(self.top), 1 << 50)
        self.maybe = np.zeros(1 << min(bits, 32), bool)
        for i, c in enumerate(self.own):
            self.maybe[(self.item_salt[i] + self.word_salt[c]) >> self.shift] = True
        vectors, bounds, owner = [], [], []
        for i, t in enumerate(found):
            f = (t % np.uint64(FEATURES)).astype(np.uint16)
            start, end, z = space.place(f, np.array([0, len(t)]))
            vectors.append(z)
            sure = np.minimum(end - start, WINDOW - STRIDE // 2)  # words that some passage surely shares
            bounds += (COSINE * sure / np.sqrt((end - start) * WINDOW)).tolist()
            owner += [i] * len(start)
        self.vectors = np.concatenate(vectors) if vectors else np.zeros((0, 1), np.float32)
        self.bounds, self.owner = np.array(bounds, np.float32), np.array(owner, np.int64)

    def weight_in(self, item: np.ndarray, cells: np.ndarray, need: np.ndarray) -> np.ndarray:
        """Weight of each item's words among the cells of its row; 0 where that is surely less than needed."""
        out = np.zeros(len(item), np.float32)
        for k in range(0, len(item), CANDIDATES):
            who, part = item[k : k + CANDIDATES], cells[k : k + CANDIDATES]
            most = self.top[part] * self.maybe[(self.item_salt[who][:, None] + self.word_salt[part]) >> self.shift]
            able = np.flatnonzero(most.sum(axis=1) + 2e-3 >= need[k : k + CANDIDATES])
            row, col = np.nonzero(most[able] > 0)
            word = part[able[row], col]
            pair = who[able[row]] * len(self.top) + word
            at = np.minimum(np.searchsorted(self.pairs, pair), len(self.pairs) - 1)
            out[k + able] = np.bincount(row, np.where(self.pairs[at] == pair, self.top[word], 0), len(able))
        return out

    def known(self, item: int, region: np.ndarray) -> list[int]:
        """The codes of a region that are the item's."""
        own = self.own[item]
        return region[own[np.minimum(np.searchsorted(own, region), len(own) - 1)] == region].tolist()


def _near(z: np.ndarray, items: Items):
    """Blocks of (passage, item, cosine) above the items' bounds."""
    for k in range(0, len(z), VECTORS):
        for v in range(0, len(items.vectors), VECTORS):
            cos = z[k : k + VECTORS] @ items.vectors[v : v + VECTORS].T
            p, c = np.nonzero(cos >= items.bounds[v : v + VECTORS])
            if len(p):
                yield p + k, items.owner[c + v], cos[p, c]


def _search(space, items):
    """(id, text fingerprint, item, scores) of confirmed candidates."""

    def run(batches):
        s, q, powers = space.value, items.value, kit.Powers()
        for b in batches:
            for lo, _, buf, offs in kit.chunks(b.column(2)):
                h, first = tokens(buf, offs, powers)
                if not len(h) or not len(q.ids):
                    continue
                start, end, z = s.place((h % np.uint64(FEATURES)).astype(np.uint16), first)
                code = np.minimum(np.searchsorted(q.words, h), len(q.words) - 1)
                code = np.where(q.words[code] == h, code, len(q.words)).astype(np.int32)
                own = np.searchsorted(first, start, "right") - 1
                found: dict[tuple[int, int], tuple] = {}
                # No item can have more weight near a passage than all items' words there.
                gain = np.concatenate(([0], np.cumsum(q.top[code], dtype=np.float64)))
                near = gain[np.minimum(end + STRIDE, first[own + 1])] - gain[np.maximum(start - STRIDE, first[own])] + 1e-3
                # Texts are set apart by a gap of unknown words, so that no passage's surroundings reach another text.
                wide = WINDOW + 2 * STRIDE
                apart = np.full(len(code) + (len(first) + 1) * STRIDE + wide, len(q.words), np.int32)
                apart[np.arange(len(code)) + (np.searchsorted(first, np.arange(len(code)), "right")) * STRIDE] = code
                around = np.lib.stride_tricks.sliding_window_view(apart, wide)
                left = start + own * STRIDE  # where the surroundings of a passage begin
                need = WORD_SHARE * q.total * np.minimum(1, WINDOW / q.sizes)
                for p, item, score in _near(z, q):
                    able = near[p] >= need[item]
                    score, item, p = score[able], item[able], p[able]
                    if not len(p):
                        continue
                    # Weight of the item's words in the passage's surroundings.
                    got = q.weight_in(item, around[left[p]], need[item])
                    for j in np.flatnonzero(got + 1e-3 >= need[item]).tolist():
                        i, d = int(item[j]), int(own[p[j]])
                        size = len(q.codes[i])
                        a = max(int(first[d]), int(start[p[j]]) - max(STRIDE, size))
                        z2 = min(int(first[d + 1]), int(end[p[j]]) + max(STRIDE, size))
                        region = q.known(i, code[a:z2])
                        common = common_length(q.codes[i].tolist(), region)
                        answer = q.answers[i].tolist()
                        told = common_length(answer, region) / len(answer) if answer else 1.0
                        share = common / size
                        ok = share >= LCS_SHARE and (told >= ANSWER_SHARE or share >= 0.8) if size >= 8 else common == size
                        if ok and (found.get((d, i), (0,))[0] < share):
                            found[d, i] = (share, float(score[j]), told, int(start[p[j]] - first[d]))
                if found:
                    docs = [lo + d for d, _ in found]
                    take = pa.array(docs)
                    cols = list(zip(*found.values()))
                    yield pa.RecordBatch.from_arrays([b.column(0).take(take), b.column(1).take(take), pa.array([q.ids[i] for _, i in found], pa.int64()), pa.array(cols[1], pa.float64()), pa.array(cols[0], pa.float64()), pa.array(cols[2], pa.float64()), pa.array(cols[3], pa.int64())], ["id", "th", "item", "cosine", "lcs", "answer", "at"])

    return run


def search(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", answer_col: str | None = None) -> DataFrame:
    """A row for each document and item found in it: id, text fingerprint th, item_id, cosine, lcs_share, answer_share, word."""
    spark = docs.sparkSession
    space = latent_space(docs, text_col)
    shared = spark.sparkContext.broadcast(space)
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.xxhash64(text_col).alias("th"), F.col(text_col).cast("string").alias("text"))
    answer = F.col(answer_col).cast("string") if answer_col else F.lit(None).cast("string")
    bench = benchmark.select(F.col(item_col).cast("long").alias("item"), F.col(item_text).cast("string").alias("text"), answer.alias("answer")).where("item is not null")
    size = bench.agg(F.sum(F.octet_length("text") + F.coalesce(F.octet_length("answer"), F.lit(0)))).first()[0] or 0
    blocks = -(-size // ITEM_TEXT)
    bench = bench.withColumn("k", F.pmod(F.xxhash64("item"), F.lit(max(blocks, 1))))
    schema = "id long, th long, item long, cosine double, lcs double, answer double, at long"
    out = spark.range(0).select(*[F.lit(None).cast(kind).alias(name) for name, kind in (c.split() for c in schema.split(", "))])  # of no Python rows: these take workers of their own
    for k in range(blocks):  # each block of items against all rows
        items = Items(space, [(r["item"], r["text"], r["answer"]) for r in bench.where(F.col("k") == k).collect()])
        out = out.unionByName(rows.mapInArrow(_search(shared, spark.sparkContext.broadcast(items)), schema))
    return out.select(F.col("id").alias(id_col), "th", F.col("item").alias("item_id"), "cosine", F.col("lcs").alias("lcs_share"), F.col("answer").alias("answer_share"), F.col("at").alias("word"))


def decontaminate(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs without those that hold an item."""
    bad = kit.stored(search(docs, benchmark, id_col, text_col).select(F.col(id_col).alias("_bad"), F.col("th").alias("_th")).distinct(), "leaks")
    return docs.join(bad, docs[id_col].cast("long").eqNullSafe(bad["_bad"]) & (F.xxhash64(docs[text_col]) == bad["_th"]), "left_anti")


def decontamination(spark, sf_dir: str) -> DataFrame:
    """op4: the documents that hold a benchmark item, with the items."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    bench = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    return search(docs, bench).select("doc_id", "item_id", F.round("cosine", 6).alias("cosine"), "lcs_share", "answer_share", "word")
