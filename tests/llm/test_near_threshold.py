"""Near copies at other thresholds than op9's, against brute force."""

import collections
from fractions import Fraction

import numpy as np
import pytest

pipeline = pytest.importorskip("corpus_pipeline")
from dvq.llm import kit, near  # noqa: E402
from tests.llm.test_operators import documents, shingles, texts_of  # noqa: E402


def brute(rows, threshold):
    """Smallest id of each text's group."""
    limit, sets = Fraction(str(threshold)), {i: shingles(t) for i, t in rows}
    up, where = {i: i for i in sets}, collections.defaultdict(list)

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, s in sets.items():
        for g in s:
            where[g].append(i)
    for i, s in sets.items():
        for j, n in collections.Counter(j for g in s for j in where[g] if j > i).items():
            if n >= limit * (len(s) + len(sets[j]) - n):
                a, b = find(i), find(j)
                up[max(a, b)] = min(a, b)
    return {i: find(i) for i in sets}


def pairs():
    """Texts of 104 words and copies with the last k replaced: similarities about, at and on both sides of the thresholds."""
    rows = []
    for k in range(1, 40):
        w = [f"p{k}w{j}" for j in range(104)]
        rows += [(1000 * k, " ".join(w)), (1000 * k + 1, " ".join(w[: 104 - k] + [f"p{k}x{j}" for j in range(k)]))]
    w = [f"e{j}" for j in range(94)]  # 90 shingles; 80 of them common, 100 in all
    return [*rows, (90_000, " ".join(w)), (90_001, " ".join([*w[:84], *[f"y{j}" for j in range(10)]]))]


@pytest.mark.parametrize("threshold", [0.6, 0.8, 0.85, 0.9])
def test_groups_at_threshold(spark, sf, threshold):
    rows = texts_of(sf) + [(i + 10**6, t) for i, t in pairs()]
    docs = documents(spark, [t for _, t in rows], [i for i, _ in rows])
    assert {r["doc_id"]: r["component_id"] for r in near.near_groups(docs, threshold=threshold).collect()} == brute(rows, threshold)


def test_exactly_at_threshold(spark):
    docs = documents(spark, [t for _, t in pairs()[-2:]], [1, 2])
    assert [near.dedup(docs, threshold=t).count() for t in (0.8, 0.801)] == [1, 2]


def test_stage_takes_four_fifths(spark, sf):
    rows = texts_of(sf) + [(i + 10**6, t) for i, t in pairs()]
    left = pipeline.drop_near(spark, documents(spark, [t for _, t in rows], [i for i, _ in rows]), sf)
    assert {r["doc_id"] for r in left.collect()} == {i for i, root in brute(rows, 0.8).items() if i == root}


def test_walk_follows_threshold():
    with pytest.raises(ValueError):
        near.Walk.of(0.3)
    for t in (0.5, 0.8, 0.85, 0.9, 1.0):
        w = near.Walk.of(t)
        assert w.enough(w.num, w.den) and not w.enough(w.num - 1, w.den)
        assert near._miss(t, w.rates[: near.FIRST], w.trees, w.agree) <= near.MISS


@pytest.mark.parametrize("threshold", [0.8, 0.85])
def test_pairs_stay_together_to_the_deepest_level(threshold):
    """Pairs at the threshold, walked down every level with the operator's own steps."""
    w, rng, n = near.Walk.of(threshold), np.random.default_rng(7), 10_000
    assert near._miss(threshold, w.rates, w.trees, w.agree) <= near.MISS
    pool = rng.integers(0, 1 << 32, (n, near.POOL), np.uint32)
    other = np.where(rng.random(pool.shape) < threshold, pool, rng.integers(0, 1 << 32, pool.shape, np.uint32))
    met = ((pool == other).sum(axis=1) < w.agree).astype(bool)
    assert not met.any()
    for t in range(w.trees):
        left = np.flatnonzero(~met)
        row, path = left, np.full(len(left), kit.mix(np.array([t + 1], np.uint64))[0])
        for rate in w.rates:
            a, at_a = near._children(row, path, pool, rate)
            b, at_b = near._children(row, path, other, rate)
            same = at_a == at_b  # what went apart never meets again
            row, path = a[same], at_a[same]
        met[row] = True
    assert met.all()
