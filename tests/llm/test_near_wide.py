"""Nodes of the walk that hold more classes than a leaf."""

import random

import numpy as np
import pytest

pytest.importorskip("corpus_pipeline")
from dvq.llm import kit, near  # noqa: E402
from tests.llm.test_operators import brute_groups, documents  # noqa: E402


def test_group_of_near_copies_is_not_walked_down(spark, monkeypatch):
    """A group of near copies and texts that only some of them lead to: one level of rows is made, not one for each depth."""
    stored, names = kit.stored, []
    monkeypatch.setattr(near, "LEAF", 20)
    monkeypatch.setattr(kit, "stored", lambda df, name: names.append(name) or stored(df, name))
    base = [f"w{j}" for j in range(200)]
    rows = [(k, " ".join([*base[:k], f"x{k}", *base[k + 1 :]])) for k in range(150)]
    for k in range(8):  # a chain away from the group
        w = [*base[k + 1 :], *[f"z{j}" for j in range(k + 1)]]
        rows.append((1000 + k, " ".join(w)))
    random.Random(1).shuffle(rows)
    got = near.near_groups(documents(spark, [t for _, t in rows], [i for i, _ in rows]))
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in got.collect()} == brute_groups(rows)
    assert names.count("level") == 1


@pytest.mark.parametrize("families", [1, 3, 40])
def test_wide_node_loses_no_pair(spark, monkeypatch, families):
    """All pairs of one node that look similar hang together by its links, or the node goes on whole."""
    monkeypatch.setattr(near, "LEAF", 25)
    walk, rng, each = near.Walk.of(0.85), np.random.default_rng(families), 120 // families
    pool = np.concatenate([np.where(rng.random((each, near.POOL)) < 0.78, base, rng.integers(0, 1 << 32, (each, near.POOL), np.uint32)) for base in rng.integers(0, 1 << 32, (families, 1, near.POOL), np.uint32)]).astype(np.uint32)
    n = len(pool)
    pools = spark.createDataFrame([(i, 100, bytearray(p.tobytes())) for i, p in enumerate(pool)], "rep long, n long, pool binary")
    wide = spark.createDataFrame([(path, i, n, 0) for path in (7, -7) for i in range(n)], "path long, rep long, m long, least long")
    links, rest = near._wide_nodes(wide, pools, walk)
    sets = near.Sets(n)
    for r in links.collect():
        sets.join(r["a"], r["b"])
    left = {p: sorted(r["rep"] for r in rest.where(f"path = {p}").collect()) for p in (7, -7)}
    assert all(x in ([], list(range(n))) for x in left.values())
    assert families < 40 or left[7] and left[-7]
    assert families > 1 or not left[7]
    if not (left[7] and left[-7]):
        for i in range(n):
            for j in np.flatnonzero((pool == pool[i]).sum(axis=1) >= walk.agree).tolist():
                assert sets.find(i) == sets.find(j)
