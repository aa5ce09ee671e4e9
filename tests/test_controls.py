"""The sampling controls over all words, against the row-at-a-time builders."""

from collections import Counter

import pytest
from pyspark.sql import functions as F

from dvq import registry
from dvq.plans import methods
from dvq.plans.workloads import words
from dvq.reference import coin_flip_build, first_come_build


class Replay:
    """Draws the coin of the row that is looked at."""

    now = 0.0

    def random(self):
        return self.now


@pytest.mark.parametrize("tail", [2000, 100])
def test_controls_see_all_words(spark, sf, monkeypatch, tail):
    monkeypatch.setattr(methods, "TAIL", tail)
    rows = [tuple(r) for r in words(spark, sf).select("doc_id", "pos", "word", methods.coin()).collect()]
    rows = sorted(rows)
    assert len(rows) > 50_000
    rng = Replay()

    def each():
        for r in rows:
            rng.now = r[3]
            yield r[2]

    often, last = Counter(r[2] for r in rows), {r[2] for r in rows[-tail:]}
    held = {
        "coin_flip": coin_flip_build(each(), lambda x: x, methods.COIN_RATE, rng),
        "first_come": first_come_build((r[2] for r in rows), lambda x: x, methods.FIRST_COME),
        "all": set(often),
    }
    got = {r["control"]: (r["mean_rows"], r["late_share"]) for r in registry.queries()["control_coin_flip"](spark, sf).collect()}
    assert set(got) == set(held)
    for k, s in held.items():
        assert got[k] == (pytest.approx(sum(often[w] for w in s) / len(s)), pytest.approx(len(s & last) / len(last)))


def test_controls_read_past_the_first_words(spark, tmp_path):
    text = [(i, "en", " ".join("abcdefghij"[int(d)] * 2 for d in f"{i:05d}") + " " + "".join("abcdefghij"[int(d)] for d in f"{i:05d}")) for i in range(6000)]
    spark.createDataFrame(text, "doc_id long, lang string, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {r["control"]: r for r in registry.queries()["control_coin_flip"](spark, str(tmp_path)).collect()}
    assert got["all"]["mean_rows"] == pytest.approx(36_000 / 6010)
