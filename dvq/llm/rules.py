"""Quality rules: a threshold table compiled into one Spark projection.

No user functions: words, lines, windows and characters are counted with
built-in expressions, one row at a time, without a shuffle.  Repeated windows
are found by sorting each text's window fingerprints (64 bits) beside their
positions, so a text of n words costs n log n, not n squared.

Cases: a null or empty text has no words, fails the base checks and is not
kept; very long texts are measured whole; a value equal to a bound keeps it;
repeated rows are judged alike; an empty table gives an empty result;
extra columns stay and clash with nothing.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from .kit import taken_name

#: name, statistic, least, most (None: no bound).
THRESHOLDS = [
    ("mean_word_length", "word_chars / n_words", 2.0, 15.0),
    ("symbols_per_word", "n_symbols / n_words", None, 0.10),
    ("repeated_lines", "n_dup_lines / n_solid_lines", None, 0.50),
    ("shouting", "n_caps / word_chars", None, 0.50),
    ("exclamations", "n_shouts / n_words", None, 0.20),
    ("stop_words", "n_stop / n_words", 0.02, None),
]
#: Frequent function words of four languages.
STOP_WORDS = (
    "the of and to in is that with for it be as on a this are by "
    "der die das und ein eine den von zu mit nicht ist sich "
    "de la el que y en los las del un una por con no para su es al lo "
    "le les des et du est pour dans qui sur au pas par elle avec"
).split()
_BLANK = r"[\x20\x09-\x0D]"


def measured(docs: DataFrame, text_col: str = "text") -> tuple[DataFrame, dict[str, str]]:
    """docs with the counts, and the column that holds each."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_solid_lines", "n_caps", "n_shouts", "n_stop"]
    own = dict(zip(names, taken_name(docs, *names)))
    w, s, p, r = taken_name(docs, "_words", "_sorted", "_found", "_lines")
    count = lambda pattern: F.regexp_count(text, F.lit(pattern)).cast("long")
    base = docs.withColumns(
        {
            w: F.filter(F.split(text, _BLANK + "+"), lambda x: x != ""),
            own["word_chars"]: F.length(text).cast("long") - count(_BLANK),
            own["n_symbols"]: count(r"[#*$%&|<>]"),
            own["n_shouts"]: count("!"),
            own["n_caps"]: count("[A-ZÄÖÜÉÈÊÇÍÓÑÁÚ]"),
            r: F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")),
        }
    )
    n = F.size(w)
    # (fingerprint, position) of each three-word window, sorted: equal windows become neighbours.
    windows = F.when(n >= 3, F.transform(F.sequence(F.lit(0), n - 3), lambda i: F.struct(F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)).alias("h"), i.alias("i"))))
    base = base.withColumns({own["n_words"]: n.cast("long"), own["n_stop"]: F.size(F.filter(w, lambda x: x.isin(STOP_WORDS))).cast("long"), own["n_solid_lines"]: F.size(r).cast("long"), own["n_dup_lines"]: (F.size(r) - F.size(F.array_distinct(r))).cast("long"), s: F.sort_array(F.coalesce(windows, F.array().cast("array<struct<h:bigint,i:int>>")))}).drop(w, r)
    near = lambda x, j: F.coalesce(F.get(s, j)["h"] == x["h"], F.lit(False))
    base = base.withColumn(p, F.sort_array(F.transform(F.filter(s, lambda x, j: near(x, j - 1) | near(x, j + 1)), lambda x: x["i"]))).drop(s)
    # Each found window adds the words up to the next found one, three at most.
    gaps = F.zip_with(F.slice(F.col(p), 2, F.greatest(F.size(p), F.lit(1))), F.slice(F.col(p), 1, F.greatest(F.size(p) - 1, F.lit(0))), lambda a, b: F.least(a - b, F.lit(3)))
    covered = F.when(F.size(p) == 0, F.lit(0)).otherwise(F.aggregate(gaps, F.lit(3), lambda acc, x: acc + x))
    return base.withColumn(own["n_repeat_words"], covered.cast("long")).drop(p), own


def compiled(thresholds, own: dict[str, str]) -> dict[str, Column]:
    """A boolean column for each threshold: true where the text breaks it."""
    out = {}
    for name, ratio, least, most in thresholds:
        top, bottom = (F.col(own[x.strip()]).cast("double") for x in ratio.split("/"))
        value = F.coalesce(F.try_divide(top, bottom), F.lit(0.0))
        bad = F.lit(False)
        if least is not None:
            bad = bad | (value < least)
        if most is not None:
            bad = bad | (value > most)
        out[name] = bad
    return out


def apply(docs: DataFrame, thresholds=THRESHOLDS, text_col: str = "text") -> DataFrame:
    """docs with its counts, base_failed, broken (names of broken rules) and kept."""
    base, own = measured(docs, text_col)
    failed, broken, kept = taken_name(docs, "base_failed", "broken", "kept")
    n, rep = F.col(own["n_words"]), F.col(own["n_repeat_words"])
    rules = compiled(thresholds, own)
    out = base.withColumns({failed: (n < 50) | (100 * rep > 50 * n), broken: F.array_compact(F.array(*[F.when(c, F.lit(k)) for k, c in rules.items()]))})
    return out.withColumn(kept, ~F.col(failed) & (F.size(broken) == 0))


def quality_rules(spark, sf_dir: str) -> DataFrame:
    """op3 over whole texts of documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return apply(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def oracle() -> str:
    stop = ", ".join(f"'{w}'" for w in STOP_WORDS)
    own = {k: k for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_solid_lines", "n_caps", "n_shouts", "n_stop")}
    bad = []
    for _, ratio, least, most in THRESHOLDS:
        top, bottom = (own[x.strip()] for x in ratio.split("/"))
        value = f"coalesce({top} / nullif({bottom}, 0), 0)"
        bad += [f"{value} < {least}"] * (least is not None) + [f"{value} > {most}"] * (most is not None)
    return rf"""
WITH cut AS (
  SELECT doc_id, coalesce(text, '') AS t,
         list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l
  FROM documents
), found AS (
  SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, w[i], w[i + 1], w[i + 2]) AS n
  FROM (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS i FROM cut)
), covered AS (
  SELECT doc_id, count(DISTINCT i + k) AS n_repeat_words FROM found, (SELECT unnest([0, 1, 2]) AS k) WHERE n > 1 GROUP BY doc_id
), counts AS (
  SELECT c.doc_id, len(w) AS n_words, length(regexp_replace(t, '[\x20\x09-\x0D]', '', 'g')) AS word_chars,
         length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) AS n_symbols, len(l) - len(list_distinct(l)) AS n_dup_lines,
         len(l) AS n_solid_lines, length(regexp_replace(t, '[^A-ZÄÖÜÉÈÊÇÍÓÑÁÚ]', '', 'g')) AS n_caps,
         length(regexp_replace(t, '[^!]', '', 'g')) AS n_shouts, len(list_filter(w, lambda x: x IN ({stop}))) AS n_stop,
         coalesce(n_repeat_words, 0) AS n_repeat_words
  FROM cut c LEFT JOIN covered USING (doc_id)
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
       NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AND NOT ({" OR ".join(bad)}) AS kept
FROM counts
"""
