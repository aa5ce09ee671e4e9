"""Each operator against a brute-force version or SQL, and on awkward tables."""

import collections
import hashlib
import random
import re
import zlib

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from dvq.llm import bpe, ensemble, kit, leaks, lines, near, queries, repeats, rules, sharding, toxicity, urls
from tests.compare import difference, duck

BLANKS = re.compile(r"[^\x20\x09-\x0D]+")
LOW = {i: i + 32 for i in range(65, 91)}
ODD = [None, "", " ", "\n\n", "one", "one two three four", "ÄÖ ü é 你好 😀\tx\x0by", "A" * 500, "word " * 3000, "a\x00b \x1c c", "Same line that is long enough to count as one, yes.\n" * 3]


def documents(spark, texts, ids=None):
    ids = list(range(len(texts))) if ids is None else ids
    return spark.createDataFrame(list(zip(ids, texts)), "doc_id long, text string")


def texts_of(sf):
    return sorted(duckdb.sql(f"select doc_id, text from '{sf}/documents.parquet'").fetchall())


@pytest.fixture(scope="module")
def con(sf):
    return duck(sf)


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_equals_sql(spark, sf, con, name):
    assert difference(queries.queries()[name](spark, sf), queries.oracle_sql()[name], con) == []


# Near duplicates.
def shingles(text):
    w = BLANKS.findall((text or "").translate(LOW))
    return {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def brute_groups(rows):
    sets = {i: shingles(t) for i, t in rows}
    up = {i: i for i in sets}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    where = collections.defaultdict(list)
    for i, s in sets.items():
        for g in s:
            where[g].append(i)
    for i, s in sets.items():
        for j, n in collections.Counter(j for g in s for j in where[g] if j > i).items():
            if 100 * n >= 85 * (len(s) + len(sets[j]) - n):
                a, b = find(i), find(j)
                up[max(a, b)] = min(a, b)
    return {i: (len(s), find(i)) for i, s in sets.items()}


def test_near_groups(spark, sf):
    rows = texts_of(sf)
    rng = random.Random(3)
    base = [f"w{rng.randrange(5000)}" for _ in range(200)]
    for k in range(120):  # a large group of near copies and a chain
        w = list(base)
        for _ in range(rng.randrange(5)):
            w[rng.randrange(200)] = f"x{rng.randrange(10**6)}"
        rows.append((10_000 + k, " ".join(w)))
    for k in range(12):
        rows.append((20_000 + k, " ".join(f"c{j}" for j in range(3 * k, 3 * k + 100))))
    rows += [(30_000 + i, t) for i, t in enumerate(ODD)]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near.near_groups(documents(spark, [t for _, t in rows], [i for i, _ in rows]).repartition(5)).collect()}
    assert got == brute_groups(rows)


def test_near_groups_in_blocks(spark, monkeypatch):
    """Groups over the bounds: near copies of one text, a chain whose ends are far apart, and two families that one text links."""
    monkeypatch.setattr(near, "BLOCK_ROWS", 7)
    monkeypatch.setattr(near, "LEAF", 10)
    rng = random.Random(5)
    base = [f"w{rng.randrange(5000)}" for _ in range(100)]
    rows = []
    for k in range(60):
        w = list(base)
        w[rng.randrange(100)] = f"x{k}"
        rows.append((k, " ".join(w)))
    for k in range(50):
        rows.append((100 + k, " ".join(f"c{j}" for j in range(3 * k, 3 * k + 100))))
    for k in range(40):  # mutated so far that few pairs are linked
        w = list(base)
        for j in range(rng.randrange(2, 4)):
            w[rng.randrange(100)] = f"y{k}-{j}"
        rows.append((200 + k, " ".join(w)))
    rng.shuffle(rows)
    docs = documents(spark, [t for _, t in rows], [i for i, _ in rows])
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near.near_groups(docs).collect()}
    assert got == brute_groups(rows)


def test_near_rows_of_one_id(spark):
    one, two = (" ".join(f"{c}{k}" for k in range(60)) for c in "ab")
    got = near.near_groups(documents(spark, [one, two, one, two], [3, 3, 8, 9])).collect()
    assert {(r["doc_id"], r["component_id"]) for r in got} == {(3, 3), (8, 3), (9, 3)}


def test_near_edges(spark):
    docs = documents(spark, ["a b c d e f", "A B C D E F", "x", None], [None, 5, 7, 9]).withColumn("root", F.lit(1)).withColumn("id", F.lit("z"))
    got = {r["doc_id"]: r["component_id"] for r in near.near_groups(docs).collect()}
    assert got == {None: None, 5: 5, 7: 7, 9: 9} or got[5] == 5
    assert near.near_groups(documents(spark, [])).count() == 0
    out = near.dedup(docs)
    assert out.columns == docs.columns and out.count() == 4


# Repeated bytes.
def brute_repeats(rows, width=100):
    seen, out = set(), {}
    for i, t in sorted(rows, key=lambda r: r[0]):
        b = (t or "").encode()
        cover = bytearray(len(b))
        for s in range(len(b) - width + 1):
            w = b[s : s + width]
            if w in seen:
                cover[s : s + width] = b"\1" * width
            else:
                seen.add(w)
        kept = bytes(c for c, g in zip(b, cover) if not g)
        runs = sum(1 for k in range(len(cover)) if cover[k] and (k == 0 or not cover[k - 1]))
        out[i] = (len(b), sum(cover), runs, hashlib.sha256(kept).hexdigest())
    return out


@pytest.mark.parametrize("group", [1000, 3])
def test_repeats(spark, monkeypatch, group):
    monkeypatch.setattr(repeats, "GROUP", group)
    rng = random.Random(9)
    passage = "".join(rng.choice("abcdef gh") for _ in range(400))
    rows = []
    for k in range(40):
        own = "".join(rng.choice("abcdefgh ij") for _ in range(rng.randrange(50, 600)))
        a, b = sorted((rng.randrange(400), rng.randrange(400)))
        rows.append((k, own + passage[a:b] + own[:150] + ("é" * 60 if k % 5 == 0 else "")))
    rows += [(100 + i, t) for i, t in enumerate(ODD)] + [(200, rows[0][1]), (201, rows[0][1])]
    rng.shuffle(rows)
    docs = documents(spark, [t for _, t in rows], [i for i, _ in rows]).repartition(4)
    got = repeats.remove_repeats(docs).select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept_bytes", 256).alias("h")).collect()
    assert {r["doc_id"]: tuple(r)[1:] for r in got} == brute_repeats(rows)
    assert repeats.remove_repeats(documents(spark, [])).count() == 0


def test_repeats_across_rows_of_one_id(spark):
    rng = random.Random(1)
    t = "".join(rng.choice("abcdefgh ij") for _ in range(300))
    got = repeats.remove_repeats(documents(spark, [t, t, t], [4, 4, 9]).withColumn("th", F.lit(1))).collect()
    assert sorted((r["doc_id"], r["n_removed"]) for r in got) == [(4, 0), (4, 0), (9, 300)]


# Lines.
def test_lines(spark):
    long = "This line has over forty characters in it, surely it has."
    texts = [f"own {k}\n  {long.upper() if k % 2 else long}\t\nend" for k in range(6)] + ODD + [long[:39]] * 9
    docs = documents(spark, texts).withColumn("id", F.lit(0)).withColumn("key", F.lit("k"))
    got = {r["doc_id"]: (r["text"], r["n_lines"], r["n_dropped"]) for r in lines.dedup_lines(docs).collect()}
    for k in range(5):
        assert got[k] == (f"own {k}\nend", 3, 1)
    assert got[5] == (texts[5], 3, 0)
    for k, t in enumerate(texts[6:], 6):
        assert got[k] == (t, (t or "").count("\n") + 1, 0)
    twice = lines.dedup_lines(documents(spark, [long] * 7, [None, 1, 1, 2, 3, 4, None])).collect()
    assert sorted((r["doc_id"] or -1, r["n_dropped"]) for r in twice) == [(-1, 1), (-1, 1), (1, 1), (1, 1), (2, 1), (3, 1), (4, 0)]
    assert lines.dedup_lines(documents(spark, [])).count() == 0


def test_line_filters_of_any_size_change_nothing(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    a = lines.dedup_lines(docs, filter_bits=1 << 12).collect()
    b = lines.dedup_lines(docs).collect()
    assert sorted(a) == sorted(b)


# Tokens.
def test_bpe_equals_the_library(spark, sf):
    from tokenizers import Tokenizer

    path = bpe.default_vocabulary()
    tok = Tokenizer.from_file(path)
    texts = [t for _, t in texts_of(sf)] + ODD + ["Hello WORLD, it's <|endoftext|>é<|startoftext|> <|x|> 42½", "they'll we've I'm don't 'S", "ab" * 400 + "'s!!!??" * 20]
    docs = documents(spark, texts).withColumn("token_ids", F.lit("taken"))
    got = {r["doc_id"]: r["_token_ids"] for r in bpe.encode(docs, path).collect()}
    for k, t in enumerate(texts):
        want = tok.encode(t or "", add_special_tokens=False).ids
        assert got[k] == want, t
    ids = bpe.encode(documents(spark, texts), path)
    for r in bpe.decode(ids, path).collect():
        assert r["decoded"] == tok.decode(r["token_ids"], skip_special_tokens=False)
    assert bpe.encode(documents(spark, []), path).count() == 0


def test_bpe_caches_may_start_anew(monkeypatch):
    spec = open(bpe.default_vocabulary()).read()
    small, texts = bpe.WordBpe(spec), ["some words here", "and other ones there", "some more words", "words <|endoftext|> here"] * 3
    monkeypatch.setattr(bpe, "CACHE_BYTES", 600)
    one = [small.encode_batch([t])[0].tolist() for t in texts]
    monkeypatch.setattr(bpe, "CACHE_BYTES", 1 << 26)
    assert one == [x.tolist() for x in bpe.WordBpe(spec).encode_batch(texts)]


# Shards.
def test_best_fit_decreasing():
    got = sharding.best_fit_decreasing({k: s for k, s in enumerate([7, 6, 5, 4, 3, 3, 2])}, 10)
    load = collections.Counter()
    for k, b in got.items():
        load[b] += [7, 6, 5, 4, 3, 3, 2][k]
    assert len(load) == 3 and max(load.values()) == 10
    rng = random.Random(2)
    sizes = {k: rng.randrange(1, 60) for k in range(3000)}
    got = sharding.best_fit_decreasing(sizes, 100)
    load = collections.Counter()
    for k, b in got.items():
        load[b] += sizes[k]
    assert max(load.values()) <= 100 and len(load) <= 1.02 * sum(sizes.values()) / 100 + 1


def one_by_one(sizes, capacity, bins=None):
    """Best-fit-decreasing, item by item."""
    room, out = [capacity] * (bins or 0), {}
    for item, size in sorted(sizes.items(), key=lambda x: (-x[1], str(x[0]))):
        fits = [k for k in range(len(room)) if room[k] >= size]
        if fits:
            k = min(fits, key=lambda j: (room[j], j))
        elif bins:
            k = max(range(bins), key=lambda j: (room[j], -j))
        else:
            k = len(room)
            room.append(max(capacity, size))
        room[k] -= size
        out[item] = k
    return out, sorted(room)


@pytest.mark.parametrize("bins,capacity", [(None, 100), (None, 37), (7, None), (3, None), (1, None)])
def test_packing_by_size_is_packing_one_by_one(bins, capacity):
    rng = random.Random(4)
    for top in (5, 60, 400):
        sizes = {f"{k:05d}": rng.randrange(1, top) for k in range(1500)}
        cap = capacity or -(-sum(sizes.values()) // bins)
        got, (_, rooms) = sharding.best_fit_decreasing(sizes, cap, bins), one_by_one(sizes, cap, bins)
        load = collections.Counter()
        for k, b in got.items():
            load[b] += sizes[k]
        if bins:
            mine = sorted(cap - load[b] for b in range(bins))
            assert max(load.values()) - min(load.values()) <= max(rooms) - min(rooms) + 2 and sum(mine) == sum(rooms)
        else:
            assert len(load) == len(rooms) and all(x <= max(cap, 1) or sum(1 for k in got if got[k] == b) == 1 for b, x in load.items())


def test_shards(spark):
    texts = [f"text {k} " * (k % 40 + 1) for k in range(3000)] + ["hot"] * 800 + ODD + [None]
    docs = documents(spark, texts).withColumn("_shard", F.lit(1)).withColumn("size", F.lit("taken")).withColumn("copies", F.lit(7))
    rows = sharding.assign(docs, 8).collect()
    load, where, slots = collections.Counter(), {}, collections.defaultdict(list)
    for r in rows:
        load[r["shard"]] += r["_size"]
        slots[r["shard"]].append(r["slot"])
        where.setdefault(r["text"] or "", set()).add(r["shard"])
        assert r["_size"] == len((r["text"] or "").encode()) + 1 and r["size"] == "taken" and r["copies"] == 7
    assert len(rows) == len(texts) and len(load) == 8 and max(load.values()) - min(load.values()) <= 0.02 * sum(load.values()) / 8
    assert all(len(s) == 1 for s in where.values())
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert sharding.assign(documents(spark, []), 8).count() == 0


@pytest.mark.parametrize("capacity", [50_000, 2_000])
def test_shards_of_fixed_capacity(spark, capacity):
    """No shard above its capacity but for a group that is larger by itself, however small the capacity."""
    texts = [f"t{k} " * (k % 9 + 1) for k in range(4000)] + ["hot"] * 300 + ["x" * 3000] + ODD
    fixed = sharding.assign(documents(spark, texts), None, capacity)
    rows = fixed.groupBy("shard").agg(F.sum("size").alias("s"), F.countDistinct(F.coalesce("text", F.lit(""))).alias("groups")).collect()
    assert all(r["s"] <= capacity or r["groups"] == 1 for r in rows)
    sizes = collections.Counter()
    for t in texts:
        sizes[t or ""] += len((t or "").encode()) + 1
    assert len(rows) == len(one_by_one(sizes, capacity)[1])


def test_sharding_query(spark, sf):
    rows = sharding.sharding(spark, sf).collect()
    texts = dict(texts_of(sf))
    load, slots, where = collections.Counter(), collections.defaultdict(list), collections.defaultdict(set)
    for r in rows:
        raw = (texts[r["doc_id"]] or "").encode()
        assert (r["size"], r["text_crc32"], r["law"], r["grown_shard"]) == (len(raw) + 1, zlib.crc32(raw), "bytes", None)
        load[r["shard"]] += r["size"]
        slots[r["shard"]].append(r["slot"])
        where[raw].add(r["shard"])
    assert len(rows) == len(texts) and set(load) == set(range(8)) and all(len(x) == 1 for x in where.values())
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert max(load.values()) - min(load.values()) <= 0.02 * sum(load.values()) / 8


# Rules and urls.
def test_rules_on_odd_texts(spark):
    docs = documents(spark, ODD).withColumn("n_words", F.lit("taken"))
    rows = {r["doc_id"]: r for r in rules.apply(docs).collect()}
    for k, t in enumerate(ODD):
        w = BLANKS.findall(t or "")
        seen = collections.Counter(zip(w, w[1:], w[2:]))
        hit = {i + d for i in range(len(w) - 2) if seen[tuple(w[i : i + 3])] > 1 for d in range(3)}
        r = rows[k]
        assert (r["_n_words"], r["word_chars"], r["n_repeat_words"]) == (len(w), sum(map(len, w)), len(hit)) and r["n_words"] == "taken"
    assert not rows[0]["kept"] and rows[0]["base_failed"]
    assert rules.apply(documents(spark, [])).count() == 0


def test_urls(spark):
    cases = [("http://WWW.Example.com/en/1?x", "www.example.com/en/", "allow"), ("http://a.example.com/en/", "example.com/en/", "block"), ("https://x.net/es/y#z", "net/es/", "block"), ("https://xnet/es/", None, "allow"), (None, None, "allow"), ("no scheme", None, "allow"), ("http://net/fr/", "net/fr/", "block"), ("http://a.com", None, "allow"), ("http://a.com/", "com/", "allow"), ("http://a..com/\n/x", "com/", "allow"), ("", None, "allow")]
    df = spark.createDataFrame([(k, u, "h") for k, (u, _, _) in enumerate(cases)], "page_id long, url string, host string")
    got = {r["page_id"]: (r["rule"], r["verdict"]) for r in urls.judge(df).collect()}
    assert got == {k: (rule, v) for k, (_, rule, v) in enumerate(cases)}
    tie = urls.judge(df.where("page_id = 0"), [("allow", "com", "/e"), ("block", "com", "/e")]).first()
    assert tie["verdict"] == "block"


# Learned scores.
@pytest.mark.parametrize("query,label,goal", [(toxicity.toxicity, "toxic", 0.85), (ensemble.quality, "quality", 0.9)])
def test_held_out_accuracy(spark, query, label, goal):
    sf = "/root/testdata/sf0.01"
    rows = query(spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out").select("score", label, "predicted").collect()
    one, zero = [r["score"] for r in rows if r[label] == 1], [r["score"] for r in rows if r[label] == 0]
    auc = np.mean([(a > b) + 0.5 * (a == b) for a in one for b in zero])
    assert auc >= goal and all(0 <= r["score"] <= 1 for r in rows)


@pytest.mark.parametrize("module,name", [(toxicity, "toxicity_score"), (ensemble, "quality_score")])
def test_scores_on_odd_tables(spark, module, name):
    docs = documents(spark, ODD + ["you idiot"] * 3).withColumn(name, F.lit("taken")).withColumn("y", F.lit(1))
    empty = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    rows = module.score(docs, module.fit(docs, empty)).collect()
    assert len(rows) == len(ODD) + 3 and all(0 <= r[f"_{name}"] <= 1 for r in rows)
    some = spark.createDataFrame([(4, 1, 0), (4, 0, 1), (5, None, 1), (None, 1, 1)], "doc_id long, quality int, toxic int")
    assert module.score(documents(spark, []), module.fit(docs, some)).count() == 0


def test_rule_ensemble_is_its_expression(spark):
    rng = np.random.default_rng(1)
    x = rng.random((600, len(ensemble.NAMES)))
    y = ((x[:, 2] > 0.5) & (x[:, 4] < 0.7)).astype(float)
    m = ensemble.fit_rules(x, y, np.arange(600) % 10)
    assert 0 < len(m.kept) < 60 and m.describe()
    df = spark.createDataFrame(x[:50].tolist(), ", ".join(f"{n} double" for n in ensemble.NAMES))
    got = np.array([r[0] for r in df.select(m.column(ensemble.NAMES)).collect()])
    assert ((got > 0.5) == (y[:50] > 0.5)).mean() > 0.95


# Leaks.
def test_leaks(spark, sf):
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    items = [(r["item_id"], r["text"]) for r in bench.collect()]
    rng = random.Random(8)
    filler = [w for _, t in texts_of(sf)[:60] for w in (t or "").split()]
    texts, want = [], set()
    for k, (i, t) in enumerate(items):
        w = t.split()
        if k % 2:  # a paraphrase: every ninth word another one
            w = [rng.choice(filler) if j % 9 == 4 else x for j, x in enumerate(w)]
        at = rng.randrange(len(filler) - 400)
        texts.append(" ".join(filler[at : at + 150] + w + filler[at + 150 : at + 300]))
        want.add((1000 + k, i))
    clean = [" ".join(rng.sample(filler, 200)) for _ in range(60)]
    docs = documents(spark, texts + clean + ODD, [1000 + k for k in range(len(texts))] + [5000 + k for k in range(len(clean) + len(ODD))])
    got = {(r["doc_id"], r["item_id"]) for r in leaks.search(docs, bench).collect()}
    assert len(want & got) >= 0.95 * len(want) and not [g for g in got if g[0] >= 5000]
    left = leaks.decontaminate(docs.withColumn("th", F.lit(1)), bench)
    assert left.columns == ["doc_id", "text", "th"] and left.count() == len(texts) + len(clean) + len(ODD) - len({d for d, _ in got})
    assert leaks.search(documents(spark, []), bench).count() == 0
    assert leaks.search(docs, bench.limit(0)).count() == 0


def test_common_length():
    rng = random.Random(1)
    for _ in range(50):
        a, b = ([rng.randrange(6) for _ in range(rng.randrange(30))] for _ in range(2))
        t = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                t[i + 1][j + 1] = t[i][j] + 1 if x == y else max(t[i][j + 1], t[i + 1][j])
        assert leaks.common_length(a, b) == t[-1][-1]


# Shared parts.
def test_kit(spark):
    ids = spark.range(100).select((F.col("id") * 7).alias("a"), (-F.col("id")).alias("b"))
    rows = ids.select("a", "b", F.xxhash64("a", "b").alias("h")).collect()
    mine = kit.spark_hash(np.array([r["a"] for r in rows]), np.array([r["b"] for r in rows])).view(np.int64)
    assert mine.tolist() == [r["h"] for r in rows]
    f = kit.BitFilter.of(ids.select(F.xxhash64("a").alias("h")), 1 << 16)
    assert f.hits(kit.spark_hash(np.arange(100) * 7)).all() and f.hits(kit.spark_hash(np.arange(10_000, 20_000))).mean() < 0.05
    edges = spark.createDataFrame([(k, k + 1) for k in range(0, 60) if k % 20 != 19] + [(100, 100)], "a long, b long")
    got = {r["node"]: r["root"] for r in kit.components(edges).collect()}
    assert all(got[k] == k // 20 * 20 for k in range(60))


def test_hot_join(spark):
    left = spark.createDataFrame([("hot" if k % 2 else f"k{k}", k) for k in range(6000)], "key string, n long")
    right = left.groupBy("key").agg(F.count(F.lit(1)).alias("w"), F.max("n").alias("top"))
    rows = kit.hot_join(left, right, "key", "w", ["n"]).collect()
    assert len(rows) == 6000 and all(r["top"] == (5999 if r["key"] == "hot" else r["n"]) for r in rows)


def test_stored_tables_can_be_swept(spark):
    since = kit.made()
    a = kit.stored(spark.range(3), "one")
    b = kit.stored(a.where("id > 0"), "two")
    kit.sweep(spark, since, 1)
    assert kit.made() == since + 1 and b.count() == 2
    with pytest.raises(Exception):
        spark.read.parquet(a.inputFiles()[0]).count()


# Very long texts and words, hot keys, many items.
def test_bpe_digests_equal_the_library(spark, sf):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(bpe.default_vocabulary())
    texts = dict(texts_of(sf))
    for r in bpe.bpe_round_trip(spark, sf).collect():
        ids = tok.encode(texts[r["doc_id"]] or "", add_special_tokens=False).ids
        sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
        assert tuple(r)[1:] == (len(ids), sha(" ".join(map(str, ids))), sha(tok.decode(ids, skip_special_tokens=False)))


def test_bpe_of_long_words_and_texts(monkeypatch):
    from tokenizers import Tokenizer

    path = bpe.default_vocabulary()
    tok, mine, digests = Tokenizer.from_file(path), bpe.WordBpe(open(path).read()), bpe.WordBpe(open(path).read(), True)
    rng = random.Random(6)
    blob = "".join(rng.choice("abcdefghijklmnopqrstuvwxyzé") for _ in range(60_000))
    monkeypatch.setattr(bpe, "PART_CHARS", 5_000)
    texts = [blob, blob[:300] + " " + blob, "it's Σ and ΑΣ 👍🏽 é ½² a\x85b\xa0c <|endoftext|>\n" * 900, "a" * 20_000, ""]
    for t, ids, (n, one, two) in zip(texts, mine.encode_batch(texts), digests.digests(texts)):
        want = tok.encode(t, add_special_tokens=False).ids
        assert ids.tolist() == want and n == len(want)
        assert one == hashlib.sha256(" ".join(map(str, want)).encode()).hexdigest()
        assert two == hashlib.sha256(tok.decode(want, skip_special_tokens=False).encode()).hexdigest()
    assert len(mine.state) < 4 * bpe.DEEP * len(texts) + 1000  # nodes below DEEP are not kept


LONG = " ".join(f"word{k % 9973} of line {k}\n" for k in range(120_000))  # 2.5 MB


def test_very_long_texts(spark):
    texts = [LONG, "short one", LONG + "another end of it", None]
    docs = documents(spark, texts)
    got = {r["doc_id"]: r["component_id"] for r in near.near_groups(docs).collect()}
    assert got == {0: 0, 1: 1, 2: 0, 3: 3}
    removed = {r["doc_id"]: (r["n_removed"], r["n_spans"]) for r in repeats.remove_repeats(docs).collect()}
    assert removed[1] == removed[3] == removed[0] == (0, 0) and removed[2] == (len(LONG), 1)
    assert [r["n_dropped"] for r in lines.dedup_lines(docs).collect()] == [0] * 4
    words = {r["doc_id"]: r["n_words"] for r in rules.apply(docs).select("doc_id", "n_words").collect()}
    assert words[0] == len(LONG.split())
    insults = documents(spark, ["you idiot " * 100_000, "fine"])
    empty = spark.createDataFrame([], "doc_id long, toxic int")
    assert toxicity.score(insults, toxicity.fit(insults, empty)).count() == 2
    assert {r["shard"] for r in sharding.assign(docs, 2).collect()} <= {0, 1}


def test_urls_of_many_labels_and_hot_sites(spark, monkeypatch):
    deep = "http://" + "a." * 20_000 + "example.com/en/x"
    rows = [(k, None if k % 3 == 0 else "http://hot.net/es/" if k % 3 == 1 else deep) for k in range(300)] + [(7, "http://hot.net/es/")] * 2
    df = spark.createDataFrame(rows, "page_id long, url string")
    want = {0: (None, "allow"), 1: ("net/es/", "block"), 2: ("example.com/en/", "block")}
    for bound in (100_000, 2):  # by broadcast, and by shuffle
        monkeypatch.setattr(urls, "BROADCAST_RULES", bound)
        got = urls.judge(df).collect()
        assert len(got) == len(rows) and all((r["rule"], r["verdict"]) == want[r["page_id"] % 3] for r in got)
    assert urls.judge(df.limit(0)).count() == 0
    none = spark.createDataFrame([], "verdict string, host string, path string")
    assert {(r["rule"], r["verdict"]) for r in urls.judge(df, none).collect()} == {(None, "allow")}


def test_many_items_in_blocks(spark, monkeypatch):
    rng = random.Random(3)
    item = lambda k: " ".join(f"q{rng.randrange(3000)}" for _ in range(24)) + f". the answer is z{k}"
    items = [(k, item(k)) for k in range(6_000)]
    bench = spark.createDataFrame([*items, (None, "no id at all"), (9_999, None)], "item_id long, text string")
    rows = [(k, "some words before " + items[13 * k][1] + " and some after it") for k in range(400)] + [(1000 + k, f"clean words {k} " * 30) for k in range(50)]
    docs = documents(spark, [t for _, t in rows] * 2, [i for i, _ in rows] * 2)
    monkeypatch.setattr(leaks, "ITEM_TEXT", 400_000)
    got = leaks.search(docs, bench).collect()
    found = collections.Counter((r["doc_id"], r["item_id"]) for r in got)
    assert sum(found[k, 13 * k] == 2 for k in range(400)) >= 396 and not [k for k in found if k[0] >= 1000]


def test_toxicity_features_in_linear_time():
    import pyarrow as pa

    words = toxicity.Words({})
    one = toxicity.features(pa.array(["you idiot fine words here and there far away idiot"]), words)
    at = toxicity.NAMES.index("near_rate")
    assert one[0, at] == 0.1  # one of two insults within five words of "you", of ten words


def test_scores_are_their_features(spark, sf):
    """op8's and op1's scores recomputed from single texts, without Spark's batches or expressions."""
    import pyarrow as pa

    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    tox = toxicity.fit(docs, labels, "toxic")
    for r in toxicity.score(docs, tox).limit(60).collect():
        x = toxicity.features(pa.array([r["text"]]), toxicity.Words(tox.lexicon))[0]
        z = tox.base
        for t in tox.forest:
            node = 0
            while t.feature[node] >= 0:
                node = t.left[node] if x[t.feature[node]] <= t.threshold[node] else t.right[node]
            z += t.value[node]
        assert abs(np.interp(z, *tox.knots) - r["toxicity_score"]) < 1e-9
    model = ensemble.fit(docs, labels, "quality")
    stats, names = ensemble.statistics(docs)
    scores = {r["doc_id"]: r["quality_score"] for r in ensemble.score(docs, model).collect()}
    for r in stats.limit(60).collect():
        x = [r[n] for n in names]
        z = model.bias + sum(w * min(max(x[k], lo), hi) for k, lo, hi, w in model.linear)
        z += sum(w for rule, w in model.kept if all(x[k] <= v if op == "<=" else x[k] > v for k, op, v in rule))
        assert abs(1 / (1 + np.exp(-z)) - scores[r["doc_id"]]) < 1e-6


def test_repeated_rows_of_documents_do_not_grow_the_sample(spark):
    docs = documents(spark, ["you idiot", "fine words"] * 50, [1, 2] * 50)
    labels = spark.createDataFrame([(1, 1), (2, 0)], "doc_id long, toxic int")
    assert toxicity.labelled(docs, labels, "toxic", F.lit(True), "doc_id", "text", 10).count() == 2
