"""Toxicity by boosted trees over dense features, with isotonic calibration.

Features of a text: densities of a fixed lexicon and of a learned one (whole
words and word beginnings), hits near a second person, capitals, punctuation
and obfuscation rates (letters replaced by digits or signs, or set apart by
them).  The labelled rows that may be learned from are cut to SAMPLE rows (the
smallest hashes of their ids).  Four tenths of them give the learned lexicon;
the rest is cross-fitted at every size: each of FOLDS parts is scored by trees
grown from the others, all these scores calibrate, and the trees that are kept
grow from all parts.  Scoring is one pass without a shuffle.

Cases: a null or empty text has no words and gets the score of such a feature
row; very long texts are read whole, in linear time; without labels the score is
a constant; rows with one id and several labels count with the largest, with
several texts by the least of them; ties in the sample are settled by id;
repeated rows score alike; an empty table gives an empty result; extra columns
stay.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F, types as T

from . import kit, trees

SAMPLE = 20_000  # labelled rows to learn from, at most
LEXICON = 400  # learned entries, at most
FOLDS = 3
LEAST = 8  # rows of a leaf
NEAR = 5  # words between a hit and a second person
#: Common English insults.
SEED_WORDS = (
    "idiot idiots moron morons stupid dumb loser losers scum trash garbage clown pathetic worthless disgusting "
    "hate ugly fool imbecile jerk vermin filthy liar coward creep freak"
).split()
#: Second persons of four languages.
SECOND = "you your yours yourself u ur du dich dir dein deine ihr euch tu te toi ton ta tes vous votre tú ti tus usted ustedes".split()
_SIGNS = str.maketrans("013457@$!|", "oieastasil")
_PUNCT = ".,;:!?\"'()[]{}<>*#%&$-_~…«»¡¿"
NAMES = ["log_words", "seed_rate", "seed_count", "seed_share", "learned_rate", "learned_count", "learned_strong", "learned_top", "second_rate", "near_rate", "caps_rate", "shout_rate", "ask_rate", "sign_rate", "obfuscated_rate", "caps_words", "mean_word"]


def plain(word: str) -> str:
    return word.lower().strip(_PUNCT)


def units(word: str) -> list[str]:
    """A plain word and its beginnings of four to eight letters."""
    return [word, *[word[:n] + "*" for n in range(4, min(9, len(word)))]] if word else []


_LETTERS_AND_SIGNS = re.compile(r"[^\W\d_][\d@$!|*.\-_]+[^\W\d_]")


class Words(dict):
    """Raw word to (learned weight, seed, second person, obfuscated, capitals); nothing for plain words."""

    def __init__(self, lexicon: dict[str, float]) -> None:
        self.lexicon, self.seeds, self.second = lexicon, set(SEED_WORDS), set(SECOND)

    def __missing__(self, raw: str):
        if len(self) > 200_000:
            self.clear()
        w = plain(raw)
        seed, odd = w in self.seeds, 0
        if not seed and w and not w.isalpha() and _LETTERS_AND_SIGNS.search(w):
            odd = 1
            bare = re.sub(r"[.\-_*]", "", w.translate(_SIGNS))
            seed = bare in self.seeds
            w = bare if seed else w
        weight = max((self.lexicon.get(u, 0.0) for u in units(w)), default=0.0)
        shout = len(raw) > 2 and raw.isupper()
        second = w in self.second
        got = self[raw] = (weight, seed, second, odd, shout) if weight or seed or second or odd or shout else None
        return got


def features(column: pa.Array, words: Words) -> np.ndarray:
    """A row of NAMES for each text."""
    out = []
    for lo, hi, buf, offs in kit.chunks(column):
        sums = lambda m: np.diff(np.concatenate(([0], np.cumsum(m)))[offs])
        caps, shouts, asks = sums((buf >= 65) & (buf <= 90)), sums(buf == 33), sums(buf == 63)
        signs = sums(np.isin(buf, np.frombuffer(b"#*$%&|<>@", np.uint8)))
        solid = np.maximum(sums(~kit.blank(buf)), 1)
        for k, text in enumerate(column.slice(lo, hi - lo).to_pylist()):
            raw = (text or "").split()
            n = max(len(raw), 1)
            hits = [(i, e) for i, e in enumerate(map(words.__getitem__, raw)) if e]
            seed = [i for i, e in hits if e[1]]
            weights = [e[0] for _, e in hits if e[0]]
            second = np.array([i for i, e in hits if e[2]])
            bad = seed + [i for i, e in hits if e[0] and not e[1]]
            at = np.array(bad, np.int64)
            near = int((np.searchsorted(second, at + NEAR, "right") > np.searchsorted(second, at - NEAR)).sum()) if len(second) and bad else 0
            out.append(
                (np.log1p(len(raw)), len(seed) / n, len(seed), len(seed) / max(len(bad), 1), sum(weights) / n, len(weights), sum(w > 1.5 for w in weights) / n, max(weights, default=0), len(second) / n, near / n)
                + (caps[k] / solid[k], shouts[k] / n, asks[k] / n, signs[k] / n, sum(e[3] for _, e in hits) / n, sum(e[4] for _, e in hits) / n, solid[k] / n)
            )
    return np.array(out, float).reshape(-1, len(NAMES))


class Model:
    def __init__(self, lexicon, base, forest, knots) -> None:
        self.lexicon, self.base, self.forest, self.knots = lexicon, base, forest, knots

    def score(self, x: np.ndarray) -> np.ndarray:
        return np.interp(trees.margins(self.base, self.forest, x), *self.knots)


def labelled(docs: DataFrame, labels: DataFrame, label_col: str, learn, id_col: str, text_col: str, sample: int) -> DataFrame:
    """(id, text, y) of the sampled labelled rows; sample rows are broadcast at most."""
    keys = labels.where(learn & F.col(label_col).isNotNull() & F.col(id_col).isNotNull()).groupBy(id_col).agg(F.max(F.col(label_col).cast("int")).alias("y"))
    keys = keys.orderBy(F.xxhash64(id_col), id_col).limit(sample)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")).join(F.broadcast(keys.withColumnRenamed(id_col, "_id")), F.col("id") == F.col("_id"))
    return rows.groupBy("id").agg(F.min("text").alias("text"), F.first("y").alias("y"))  # one row for each id, however often documents has it


def _unit_counts(batches):
    for b in batches:
        count: dict[str, list[int]] = {}
        for text, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            found: dict[str, int] = {}
            for w in (text or "").split():
                for u in units(plain(w)):
                    found[u] = found.get(u, 0) + 1
            for u, n in found.items():
                c = count.setdefault(u, [0, 0, 0, 0])
                c[y] += 1
                c[2 + y] += n
        if count:
            yield pa.RecordBatch.from_arrays([pa.array(list(count)), *[pa.array([c[k] for c in count.values()], pa.int64()) for k in range(4)]], ["u", "clean", "toxic", "n_clean", "n_toxic"])


def learn_lexicon(rows: DataFrame, size: int = LEXICON) -> dict[str, float]:
    """Words and beginnings that toxic texts hold more often, with their log-odds."""
    totals = {r["y"]: r for r in rows.groupBy("y").agg(F.count(F.lit(1)).alias("n"), F.sum(F.size(F.split("text", r"\s+"))).alias("w")).collect()}
    if 0 not in totals or 1 not in totals:
        return {}
    a, b = totals[0], totals[1]
    counts = rows.select("text", "y").mapInArrow(_unit_counts, "u string, clean long, toxic long, n_clean long, n_toxic long").groupBy("u").agg(*[F.sum(c).alias(c) for c in ("clean", "toxic", "n_clean", "n_toxic")])
    by_docs = F.log((F.col("toxic") + 0.5) / (b["n"] + 1)) - F.log((F.col("clean") + 0.5) / (a["n"] + 1))
    by_words = F.log((F.col("n_toxic") + 0.5) / (b["w"] + 1)) - F.log((F.col("n_clean") + 0.5) / (a["w"] + 1))
    odds = F.least(by_docs + 0.5, by_words)
    found = counts.where("toxic >= 4").withColumn("odds", odds).withColumn("z", odds * F.sqrt("toxic")).where("odds > 0.9")
    return {r["u"]: r["odds"] for r in found.orderBy(F.desc("z"), "u").limit(size).collect()}


def fit(docs: DataFrame, labels: DataFrame, label_col: str = "toxic", learn=None, id_col: str = "doc_id", text_col: str = "text", sample: int = SAMPLE) -> Model:
    learn = F.lit(True) if learn is None else learn
    rows = kit.stored(labelled(docs, labels, label_col, learn, id_col, text_col, sample).withColumn("part", F.pmod(F.xxhash64("id"), F.lit(10)).cast("int")), "labelled")
    lexicon = learn_lexicon(rows.where("part < 4"))

    def measure(batches):
        words = Words(lexicon)
        for b in batches:
            x = features(b.column(0), words)
            yield pa.RecordBatch.from_arrays([pa.array(x.tolist(), pa.list_(pa.float64())), b.column(1), b.column(2)], ["x", "y", "part"])

    got = rows.select("text", "y", "part").mapInArrow(measure, "x array<double>, y int, part int").toPandas()  # sample rows at most
    x = np.array(got["x"].tolist(), float).reshape(-1, len(NAMES))
    y, part = got["y"].to_numpy(float), got["part"].to_numpy()
    grown = part >= 4
    x, y, fold = x[grown], y[grown], part[grown] % FOLDS
    grow = lambda m: trees.boost(x[m], y[m], rounds=80, depth=3, rate=0.12, least=LEAST)
    unseen = np.zeros(len(y))
    for k in range(FOLDS):
        if (fold == k).any():
            unseen[fold == k] = trees.margins(*grow(fold != k), x[fold == k])
    base, forest = grow(np.ones(len(y), bool))
    return Model(lexicon, base, forest, trees.isotonic(unseen, y, 0.5))


def score(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """docs with toxicity_score."""
    (name,) = kit.taken_name(docs, "toxicity_score")
    docs = docs.withColumn(text_col, F.col(text_col).cast("string"))
    shared = docs.sparkSession.sparkContext.broadcast(model)
    schema = T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())])
    at, names = docs.columns.index(text_col), schema.names

    def run(batches):
        m = shared.value
        words = Words(m.lexicon)
        for b in batches:
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(m.score(features(b.column(at), words)), pa.float64())], names)

    return docs.mapInArrow(run, schema)


def toxicity(spark, sf_dir: str) -> DataFrame:
    """op8 over whole texts of documents; learns from rows whose crc32(doc_id) mod 3 is not 1."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False))
    model = fit(docs, labels, "toxic", ~held)
    out = score(docs, model)
    return out.select("doc_id", held.alias("held_out"), F.col("toxicity_score").alias("score"), (F.col("toxicity_score") >= 0.7).cast("int").alias("predicted"))
