"""Quality classifier: a sparse rule ensemble compiled into Spark columns.

Boosted trees over text statistics give paths; every path is a conjunctive
rule; a lasso logistic regression over the rules (and clipped linear terms)
keeps a few with weights.  The penalty is chosen on a part of the sample that
trees and weights have not seen.  Scoring is one projection of built-in
expressions: the statistics, then a weighted sum of rules.

Learning sees SAMPLE labelled rows at most (the smallest hashes of their ids).

Cases: a null or empty text has statistics of zero and is scored by them; very
long texts are measured whole; with under 20 labelled rows, or rows of one label
only, the score is their rate, a constant; rows with one id and several labels
count with the largest; ties in the sample are settled by id; repeated rows
score alike; an empty table gives an empty result; extra columns stay.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, functions as F

from . import kit, rules, trees
from .toxicity import labelled

SAMPLE = 20_000
PENALTIES = (0.03, 0.01, 0.003, 0.001)
NAMES = ["words", "word_length", "symbols", "dup_lines", "repeats", "caps", "shouts", "stops", "line_words"]


def statistics(docs: DataFrame, text_col: str = "text") -> tuple[DataFrame, list[str]]:
    """docs with a column for each of NAMES, and their names."""
    base, own = rules.measured(docs, text_col)
    names = kit.taken_name(base, *NAMES)
    share = lambda a, b: F.coalesce(F.try_divide(F.col(own[a]).cast("double"), F.col(own[b]).cast("double")), F.lit(0.0))
    values = [F.log1p(F.col(own["n_words"]).cast("double")), share("word_chars", "n_words"), share("n_symbols", "n_words"), share("n_dup_lines", "n_solid_lines"), share("n_repeat_words", "n_words"), share("n_caps", "word_chars"), share("n_shouts", "n_words"), share("n_stop", "n_words"), share("n_words", "n_solid_lines")]
    return base.withColumns(dict(zip(names, values))).drop(*own.values()), names


class RuleEnsemble:
    def __init__(self, bias: float, linear: list[tuple[int, float, float, float]], kept: list[tuple[trees.Rule, float]]) -> None:
        self.bias, self.linear, self.kept = bias, linear, kept

    def column(self, names: list[str]) -> Column:
        """The score as an expression over the statistics' columns."""
        z = F.lit(self.bias)
        for k, lo, hi, w in self.linear:
            z = z + F.lit(w) * F.least(F.greatest(F.col(names[k]), F.lit(lo)), F.lit(hi))
        for rule, w in self.kept:
            cond = F.lit(True)
            for k, op, v in rule:
                cond = cond & (F.col(names[k]) <= v if op == "<=" else F.col(names[k]) > v)
            z = z + F.when(cond, F.lit(w)).otherwise(F.lit(0.0))
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-F.greatest(F.least(z, F.lit(35.0)), F.lit(-35.0))))

    def describe(self, names=NAMES) -> list[str]:
        return [f"{w:+.3f} if " + " and ".join(f"{names[k]} {op} {v:.4g}" for k, op, v in rule) for rule, w in self.kept]


def fit_rules(x: np.ndarray, y: np.ndarray, part: np.ndarray) -> RuleEnsemble:
    """part: 0 to 9; 8 and 9 choose the penalty."""
    p = float(np.clip(y.mean() if len(y) else 0.5, 1e-3, 1 - 1e-3))
    constant = RuleEnsemble(float(np.log(p / (1 - p))), [], [])
    if len(y) < 20 or y.min() == y.max():
        return constant
    seen = part < 8
    if not seen.any() or y[seen].min() == y[seen].max():
        return constant
    _, forest = trees.boost(x[seen], y[seen], rounds=40, depth=3, rate=0.3, least=max(3, int(seen.sum()) // 500))
    found = trees.path_rules(forest)
    lo, hi = np.quantile(x[seen], 0.025, axis=0), np.quantile(x[seen], 0.975, axis=0)
    design = lambda v: np.concatenate([np.clip(v, lo, hi), trees.rule_matrix(found, v)], axis=1)
    a, b = design(x[seen]), design(x[~seen])
    best = min(((trees.log_loss(trees.sigmoid(b @ w + c), y[~seen]), -penalty, c, w) for penalty in PENALTIES for c, w in [trees.lasso_logistic(a, y[seen], penalty)]), key=lambda t: t[:2])
    _, _, c, w = best
    k = x.shape[1]
    return RuleEnsemble(c, [(j, float(lo[j]), float(hi[j]), float(w[j])) for j in range(k) if w[j]], [(found[j], float(w[k + j])) for j in range(len(found)) if w[k + j]])


def fit(docs: DataFrame, labels: DataFrame, label_col: str = "quality", learn=None, id_col: str = "doc_id", text_col: str = "text", sample: int = SAMPLE) -> RuleEnsemble:
    rows = labelled(docs, labels, label_col, F.lit(True) if learn is None else learn, id_col, text_col, sample)
    measured, names = statistics(rows)
    got = measured.select(*names, "y", F.pmod(F.xxhash64("id"), F.lit(10)).alias("part")).toPandas()  # sample rows at most
    return fit_rules(got[names].to_numpy(float), got["y"].to_numpy(float), got["part"].to_numpy())


def score(docs: DataFrame, model: RuleEnsemble, text_col: str = "text") -> DataFrame:
    """docs with quality_score."""
    (name,) = kit.taken_name(docs, "quality_score")
    measured, names = statistics(docs, text_col)
    return measured.withColumn(name, model.column(names)).drop(*names)


def quality(spark, sf_dir: str) -> DataFrame:
    """op1 over whole texts of documents; learns from rows whose crc32(doc_id) mod 5 is not 0."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0, F.lit(False))
    model = fit(docs, labels, "quality", ~held)
    out = score(docs, model)
    return out.select("doc_id", held.alias("held_out"), F.col("quality_score").alias("score"), (F.col("quality_score") >= 0.3).cast("int").alias("predicted"))
