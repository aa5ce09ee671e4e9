"""Small learners for the driver: boosted trees, lasso logistic regression, isotonic calibration.

They see a bounded sample only, so plain numpy is enough.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

BINS = 48


@dataclass
class Tree:
    """Nodes in arrays; feature -1 marks a leaf; a row goes left if its value is at most the threshold."""

    feature: list[int]
    threshold: list[float]
    left: list[int]
    right: list[int]
    value: list[float]

    def predict(self, x: np.ndarray) -> np.ndarray:
        at = np.zeros(len(x), int)
        f, t, lo, hi = (np.array(a) for a in (self.feature, self.threshold, self.left, self.right))
        while True:
            inner = np.flatnonzero(f[at] >= 0)
            if not len(inner):
                return np.array(self.value)[at]
            k = at[inner]
            at[inner] = np.where(x[inner, f[k]] <= t[k], lo[k], hi[k])


def edges_of(x: np.ndarray) -> list[np.ndarray]:
    """Cut points of each feature: midpoints between neighbours among its quantiles."""
    out = []
    for k in range(x.shape[1]):
        q = np.unique(np.quantile(x[:, k], np.linspace(0, 1, BINS + 1), method="nearest")) if len(x) else np.zeros(0)
        out.append((q[1:] + q[:-1]) / 2)
    return out


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -35, 35)))


def grow(codes, edges, g, h, depth, least, l2) -> Tree:
    """One tree for gradients g and curvatures h, level by level from histograms."""
    n, width = codes.shape
    tree = Tree([-1], [0.0], [-1], [-1], [float(-g.sum() / (h.sum() + l2))])
    at, open_nodes = np.zeros(n, int), [0]
    bins = max((len(e) for e in edges), default=0) + 1
    for _ in range(depth):
        slot = {v: i for i, v in enumerate(open_nodes)}
        where = np.array([slot.get(v, -1) for v in range(len(tree.feature))])[at]
        ok = where >= 0
        best = [(1e-6, -1, 0)] * len(open_nodes)
        for k in range(width):
            if not len(edges[k]):
                continue
            cell = where[ok] * bins + codes[ok, k]
            size = len(open_nodes) * bins
            gs, hs, ns = (np.bincount(cell, w, size).reshape(-1, bins).cumsum(1) for w in (g[ok], h[ok], None))
            for i in range(len(open_nodes)):
                gt, ht, nt = gs[i, -1], hs[i, -1], ns[i, -1]
                gl, hl, nl = gs[i, :-1], hs[i, :-1], ns[i, :-1]
                gain = gl**2 / (hl + l2) + (gt - gl) ** 2 / (ht - hl + l2) - gt**2 / (ht + l2)
                gain[(nl < least) | (nt - nl < least)] = -1
                gain[len(edges[k]) :] = -1
                j = int(gain.argmax())
                if gain[j] > best[i][0]:
                    best[i] = (gain[j], k, j)
        following = []
        for i, node in enumerate(open_nodes):
            _, k, j = best[i]
            if k < 0:
                continue
            mine = at == node
            goes = codes[:, k] <= j
            kids = []
            for side in (mine & goes, mine & ~goes):
                kids.append(len(tree.feature))
                for a, v in ((tree.feature, -1), (tree.threshold, 0.0), (tree.left, -1), (tree.right, -1), (tree.value, float(-g[side].sum() / (h[side].sum() + l2)))):
                    a.append(v)
                at[side] = kids[-1]
            tree.feature[node], tree.threshold[node], tree.left[node], tree.right[node] = k, float(edges[k][j]), kids[0], kids[1]
            following += kids
        open_nodes = following
        if not open_nodes:
            break
    return tree


def boost(x: np.ndarray, y: np.ndarray, rounds: int = 60, depth: int = 3, rate: float = 0.15, least: int = 8, l2: float = 1.0) -> tuple[float, list[Tree]]:
    """Logistic boosting: the base log-odds and the trees (values already times the rate)."""
    p = np.clip(y.mean() if len(y) else 0.5, 1e-3, 1 - 1e-3)
    base, trees = float(np.log(p / (1 - p))), []
    if len(y) < 2 * least or y.min() == y.max():
        return base, trees
    edges = edges_of(x)
    codes = np.stack([np.searchsorted(e, x[:, k], "left") for k, e in enumerate(edges)], axis=1)
    z = np.full(len(y), base)
    for _ in range(rounds):
        q = sigmoid(z)
        tree = grow(codes, edges, q - y, q * (1 - q), depth, least, l2)
        tree.value = [rate * v for v in tree.value]
        trees.append(tree)
        z += tree.predict(x)
    return base, trees


def margins(base: float, trees: list[Tree], x: np.ndarray) -> np.ndarray:
    return base + sum((t.predict(x) for t in trees), np.zeros(len(x)))


Rule = tuple[tuple[int, str, float], ...]


def path_rules(trees: list[Tree], limit: int = 4) -> list[Rule]:
    """The conjunction of every path from a root, leaves and inner nodes alike; each once."""
    found: dict[Rule, None] = {}
    for t in trees:
        stack: list[tuple[int, dict]] = [(0, {})]
        while stack:
            node, conds = stack.pop()
            if conds and len(conds) <= limit:
                found[tuple(sorted((k[0], k[1], v) for k, v in conds.items()))] = None
            f, v = t.feature[node], t.threshold[node]
            if f >= 0:
                least, most = conds.get((f, "<="), np.inf), conds.get((f, ">"), -np.inf)
                stack.append((t.left[node], conds | {(f, "<="): min(v, least)}))
                stack.append((t.right[node], conds | {(f, ">"): max(v, most)}))
    return list(found)


def rule_matrix(rules: list[Rule], x: np.ndarray) -> np.ndarray:
    out = np.ones((len(x), len(rules)), bool)
    for j, rule in enumerate(rules):
        for f, op, v in rule:
            out[:, j] &= x[:, f] <= v if op == "<=" else x[:, f] > v
    return out.astype(float)


def lasso_logistic(x: np.ndarray, y: np.ndarray, penalty: float, steps: int = 400) -> tuple[float, np.ndarray]:
    """Intercept and weights; accelerated proximal gradient steps."""
    n, k = x.shape
    mean, dev = x.mean(0), x.std(0)
    dev[dev < 1e-9] = np.inf  # a constant gets no weight
    s = (x - mean) / dev
    w, b = np.zeros(k), float(np.log((y.mean() + 1e-3) / (1 - y.mean() + 1e-3)))
    # Largest curvature by power steps.
    v = np.ones(k) / np.sqrt(max(k, 1))
    for _ in range(20):
        v = s.T @ (s @ v)
        v /= np.linalg.norm(v) + 1e-12
    size = 1 / (0.25 * (np.linalg.norm(s @ v) ** 2 / n + 1) + 1e-9)
    at, bt, t = w.copy(), b, 1.0
    for _ in range(steps):
        r = sigmoid(s @ at + bt) - y
        new = at - size * (s.T @ r) / n
        new = np.sign(new) * np.maximum(np.abs(new) - size * penalty, 0)
        nb = bt - size * r.mean()
        u = (1 + np.sqrt(1 + 4 * t * t)) / 2
        at, bt = new + (t - 1) / u * (new - w), nb + (t - 1) / u * (nb - b)
        w, b, t = new, nb, u
    raw = w / dev
    return float(b - raw @ mean), raw


def log_loss(p: np.ndarray, y: np.ndarray) -> float:
    p = np.clip(p, 1e-6, 1 - 1e-6)
    return float(-(y * np.log(p) + (1 - y) * np.log(1 - p)).mean()) if len(y) else 0.0


def isotonic(z: np.ndarray, y: np.ndarray, prior: float = 1.0) -> tuple[np.ndarray, np.ndarray]:
    """Knots of a rising map from margin to probability: pooled neighbours, each level shrunk by a prior row."""
    if not len(z):
        return np.array([0.0]), np.array([0.5])
    order = np.argsort(z, kind="stable")
    z, y = z[order], y[order]
    rate = y.mean()
    pools: list[list[float]] = []  # sum, rows, sum of margins
    cut = np.flatnonzero(np.concatenate(([True], z[1:] != z[:-1])))
    for a, b in zip(cut, [*cut[1:], len(z)]):
        pools.append([y[a:b].sum(), b - a, z[a:b].sum()])
        while len(pools) > 1 and pools[-2][0] / pools[-2][1] >= pools[-1][0] / pools[-1][1]:
            top = pools.pop()
            pools[-1] = [p + q for p, q in zip(pools[-1], top)]
    x = np.array([p[2] / p[1] for p in pools])
    v = np.array([(p[0] + prior * rate) / (p[1] + prior) for p in pools])
    return x, np.maximum.accumulate(v)
