"""The same results in DuckDB's SQL, written on their own: builds, estimates, samples and estimators."""

from __future__ import annotations

from ..functions.hashing import LevelHash, duck_canonical, duck_priority
from ..functions.metrics import duck_ratio
from ..operators.baselines import STEPS
from .workloads import SEEDS, Size, Workload


def build(src: str, target: list[str], row_key: list[str], budget: str, cap: int, h: LevelHash, charge: bool = True) -> str:
    """Common tables src, by_value, cur, counts, kept (no leading WITH)."""
    key = ", ".join(target)
    some = " AND ".join(f"{c} IS NOT NULL" for c in target)
    count = f" + CASE WHEN n_rows >= {cap} THEN 1 ELSE 0 END" if charge else ""
    using = ", ".join(target)
    return f"""src AS ({src}),
by_value AS (
  SELECT *, {h.duck_level("bucket")} AS lvl FROM (SELECT {key}, {h.duck_bucket(target)} AS bucket, count(*) AS n_rows FROM src WHERE {some} GROUP BY {key})
),
cost AS (SELECT lvl, sum(least(n_rows, {cap}){count}) AS c FROM by_value GROUP BY lvl),
cur AS (SELECT coalesce(max(CASE WHEN above >= {budget} THEN lvl + 1 END), 0) AS cur_level FROM (SELECT lvl, sum(c) OVER (ORDER BY lvl DESC) AS above FROM cost)),
counts AS (SELECT by_value.*, least(n_rows, {cap}) AS n_kept FROM by_value, cur WHERE lvl >= cur_level),
kept AS (
  SELECT * FROM (
    SELECT s.*, c.lvl, row_number() OVER (PARTITION BY {", ".join("s." + c for c in target)} ORDER BY {duck_priority([f"s.{k}" for k in row_key], h.seed)}, {", ".join("s." + k for k in row_key)}) AS slot
    FROM src s JOIN (SELECT {key}, lvl FROM counts) c USING ({using})
  ) WHERE slot <= {cap}
)"""


def _sizes(sizes: tuple[Size, ...]) -> str:
    rows = []
    for s in sizes:
        b = f"CAST(floor({s.share!r} * n) AS BIGINT)" if s.rows is None else f"least({s.rows}, n)"
        t = str(s.cap) if s.cap is not None else f"greatest(1, least({s.cap_max}, {b} // 50))"
        rows.append(f"SELECT {b} AS B, {t} AS t FROM n")
    return " UNION ".join(rows)


def grid(w: Workload, seeds=SEEDS) -> str:
    """src, n, sizes, seeds, cur (by seed and size), kept."""
    if w.kind == "linear":
        hs = [LevelHash.linear(w.bits, s) for s in seeds]
        values = ", ".join(f"({h.seed}, {h.alpha}, {h.beta})" for h in hs)
        table, bucket, bits = f"seeds(seed, a, b) AS (VALUES {values})", f"(({w.target} * a + b) & {2**w.bits - 1})", w.bits
    else:
        values = ", ".join(f"({s})" for s in seeds)
        table, bucket, bits = f"seeds(seed) AS (VALUES {values})", f"CAST('0x' || substr(md5(seed || '|' || {duck_canonical([w.target])}), 1, 15) AS BIGINT)", 60
    level = LevelHash(w.kind, 0, bits).duck_level("bucket")
    charge = " + CASE WHEN n_rows >= t THEN 1 ELSE 0 END" if w.charge else ""
    return f"""src AS MATERIALIZED ({w.duck}), n AS (SELECT count(*) AS n FROM src), sizes AS ({_sizes(w.sizes)}), {table},
by_value AS (
  SELECT *, {level} AS lvl FROM (
    SELECT seed, {w.target}, n_rows, {bucket} AS bucket FROM (SELECT {w.target}, count(*) AS n_rows FROM src WHERE {w.target} IS NOT NULL GROUP BY {w.target}), seeds)
),
cost AS (SELECT seed, B, t, lvl, sum(least(n_rows, t){charge}) AS c FROM by_value, sizes GROUP BY seed, B, t, lvl),
cur AS (
  SELECT seed, B, t, coalesce(max(CASE WHEN above >= B THEN lvl + 1 END), 0) AS cur_level
  FROM (SELECT *, sum(c) OVER (PARTITION BY seed, B, t ORDER BY lvl DESC) AS above FROM cost) GROUP BY seed, B, t
),
kept AS (
  SELECT * FROM (
    SELECT s.*, v.seed, c.B, c.t, c.cur_level, row_number() OVER (PARTITION BY v.seed, c.B, c.t, s.{w.target} ORDER BY md5('row' || v.seed || '|' || {duck_canonical([f"s.{k}" for k in w.row_key])}), {", ".join("s." + k for k in w.row_key)}) AS slot
    FROM src s JOIN by_value v USING ({w.target}) JOIN cur c ON c.seed = v.seed AND v.lvl >= c.cur_level
  ) WHERE slot <= t
)"""


def samples(w: Workload, seeds=SEEDS) -> str:
    """picked: seed, B and the rows of the sample; needs src, n, sizes, seeds."""
    return f"""picked AS (
  SELECT * FROM (
    SELECT s.*, d.seed, row_number() OVER (PARTITION BY d.seed ORDER BY CAST('0x' || substr(md5('sample' || d.seed || '|' || {duck_canonical([f"s.{k}" for k in w.row_key])}), 1, 15) AS BIGINT), {", ".join("s." + k for k in w.row_key)}) AS place
    FROM src s, seeds d
  ) p JOIN (SELECT DISTINCT B FROM sizes) b ON p.place <= b.B
)"""


def estimators(w: Workload) -> str:
    """solved: pred, seed, B, gee, ae; needs picked and n."""
    parts = []
    for name, pred in w.preds.items():
        parts.append(f"SELECT '{name}' AS pred, seed, B, {w.target} AS v, count(*) AS j FROM picked WHERE ({pred}) AND {w.target} IS NOT NULL GROUP BY seed, B, {w.target}")
    return f"""seen AS ({" UNION ALL ".join(parts)}),
preds(pred) AS (VALUES {", ".join(f"('{p}')" for p in w.preds)}),
totals AS (SELECT pred, seed, B, r_all FROM (SELECT seed, B, count(*)::DOUBLE AS r_all FROM picked GROUP BY seed, B), preds),
parts AS (
  SELECT t.pred, t.seed, t.B, t.r_all, n.n::DOUBLE AS n,
         count(s.v)::DOUBLE AS d, coalesce(sum(j), 0)::DOUBLE AS r, count(*) FILTER (WHERE j = 1)::DOUBLE AS f1, count(*) FILTER (WHERE j = 2)::DOUBLE AS f2,
         coalesce(sum(exp(-j::DOUBLE)) FILTER (WHERE j >= 3), 0) AS s0, coalesce(sum(j * exp(-j::DOUBLE)) FILTER (WHERE j >= 3), 0) AS s1
  FROM totals t CROSS JOIN n LEFT JOIN seen s ON s.pred = t.pred AND s.seed = t.seed AND s.B = t.B
  GROUP BY t.pred, t.seed, t.B, t.r_all, n.n
),
ready AS (SELECT *, f1 + 2 * f2 AS c, greatest(n * r / r_all - r, 0) AS unseen FROM parts),
halves AS (
  SELECT pred, seed, B, f1, f2, s0, s1, c, f1 + f2 AS lo, f1 + f2 + unseen AS hi, 0 AS k FROM ready WHERE f1 > 0
  UNION ALL
  SELECT pred, seed, B, f1, f2, s0, s1, c, CASE WHEN low THEN (lo + hi) / 2 ELSE lo END, CASE WHEN low THEN hi ELSE (lo + hi) / 2 END, k + 1
  FROM (SELECT *, (lo + hi) / 2 - f1 - f2 - f1 * (s0 + (lo + hi) / 2 * exp(-c / ((lo + hi) / 2))) / (s1 + c * exp(-c / ((lo + hi) / 2))) < 0 AS low FROM halves WHERE k < {STEPS})
),
solved AS (
  SELECT a.pred, a.seed, a.B, a.d, a.r, a.f1, a.f2, a.n, sqrt(a.n / a.r_all) * a.f1 + a.d - a.f1 AS gee,
         CASE WHEN a.f1 = 0 THEN a.d
              WHEN (a.f1 + a.f2 + a.unseen) - a.f1 - a.f2 - a.f1 * (a.s0 + (a.f1 + a.f2 + a.unseen) * exp(-a.c / (a.f1 + a.f2 + a.unseen))) / (a.s1 + a.c * exp(-a.c / (a.f1 + a.f2 + a.unseen))) < 0 THEN a.d + a.unseen
              ELSE a.d + (h.lo + h.hi) / 2 - a.f1 - a.f2 END AS ae
  FROM ready a LEFT JOIN halves h ON h.pred = a.pred AND h.seed = a.seed AND h.B = a.B AND h.k = {STEPS}
)"""


def compare(w: Workload, seeds=SEEDS) -> str:
    syn = " UNION ALL ".join(f"SELECT 'synopsis' AS method, '{p}' AS pred, B, seed, (count(DISTINCT {w.target}) FILTER (WHERE {e}) * (1::BIGINT << any_value(cur_level)))::DOUBLE AS estimate FROM kept GROUP BY B, t, seed" for p, e in w.preds.items())
    exact = " UNION ALL ".join(f"SELECT '{p}' AS pred, count(DISTINCT {w.target}) FILTER (WHERE {e}) AS exact FROM src" for p, e in w.preds.items())
    return f"""WITH RECURSIVE {grid(w, seeds)},
{samples(w, seeds)},
{estimators(w)},
exact AS ({exact}),
est AS ({syn} UNION ALL SELECT 'gee', pred, B, seed, gee FROM solved UNION ALL SELECT 'ae', pred, B, seed, ae FROM solved)
SELECT method, est.pred, B, seed, round(estimate, 4) AS estimate, exact, round({duck_ratio("estimate", "exact")}, 4) AS ratio_error FROM est JOIN exact USING (pred)"""
