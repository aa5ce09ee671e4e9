"""The synopsis: kept rows, exact counts by value, and what is needed to go on."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field, replace

from pyspark.sql import DataFrame, functions as F

from ..functions.hashing import LevelHash

EXTRA = ["_bucket", "_lvl", "_pri", "_slot"]


@dataclass(frozen=True)
class Meta:
    name: str
    target: list[str]
    row_key: list[str]
    budget: int
    cap: int | None
    cur_level: int
    kind: str
    seed: int
    bits: int
    alpha: int = 0
    beta: int = 0
    charge_counts: bool = True
    n_scanned: int | None = None
    last_batch_id: int = -1
    version: int = 0
    more: dict = field(default_factory=dict)

    @property
    def hash(self) -> LevelHash:
        return LevelHash(self.kind, self.seed, self.bits, self.alpha, self.beta)

    def to_json(self) -> str:
        return json.dumps(asdict(self), sort_keys=True)

    @staticmethod
    def from_json(text: str) -> "Meta":
        return Meta(**json.loads(text))

    def with_(self, **changes) -> "Meta":
        return replace(self, **changes)


@dataclass(frozen=True)
class DistinctSynopsis:
    """rows: the source's columns and EXTRA; counts: target, _bucket, _lvl, n_rows, n_kept, coin, owed_in, owed_out."""

    rows: DataFrame
    counts: DataFrame
    meta: Meta

    @property
    def scale(self) -> int:
        return 1 << self.meta.cur_level

    def source_rows(self) -> DataFrame:
        """The kept rows with the source's columns only: takes the table's place in a query."""
        return self.rows.drop(*EXTRA)

    def as_view(self, name: str) -> int:
        """Registers the rows as a view; the answer over it is to be multiplied by what is returned."""
        self.source_rows().createOrReplaceTempView(name)
        return self.scale

    def space(self) -> DataFrame:
        """Kept rows, values and the charged size."""
        charge = F.when(F.col("n_rows") >= self.cap_or_all, 1).otherwise(0) if self.meta.charge_counts else F.lit(0)
        return self.counts.agg(F.lit(self.meta.cur_level).alias("cur_level"), F.coalesce(F.sum("n_kept"), F.lit(0)).cast("long").alias("kept_rows"), F.count(F.lit(1)).alias("kept_values"), F.coalesce(F.sum(F.col("n_kept") + charge), F.lit(0)).cast("long").alias("charged"))

    @property
    def cap_or_all(self) -> int:
        return self.meta.cap if self.meta.cap is not None else (1 << 62)

    def raised(self, level: int) -> "DistinctSynopsis":
        """Without the values below a level: eviction is a filter on the stored level."""
        level = max(level, self.meta.cur_level)
        keep = F.col("_lvl") >= level
        return DistinctSynopsis(self.rows.where(keep), self.counts.where(keep), self.meta.with_(cur_level=level))


def cost_of(n, cap: int | None, charge: bool):
    """Size of a value with n rows: its kept rows, and one more for its count once the cap is reached."""
    if cap is None:
        return n.cast("long")
    kept = F.least(n, F.lit(cap)).cast("long")
    return kept + F.when(n >= cap, 1).otherwise(0) if charge else kept


def choose_level(counts: DataFrame, meta: Meta) -> int:
    """The smallest level, from the current one on, at which the size lies under the budget.

    One small aggregate reaches the driver: a row for each level."""
    if meta.cap is not None and meta.budget <= meta.cap + 1:
        raise ValueError("the budget must exceed the cap by two rows")
    cost = {r["_lvl"]: r["cost"] for r in counts.groupBy("_lvl").agg(F.sum(cost_of(F.col("n_rows"), meta.cap, meta.charge_counts)).alias("cost")).collect()}
    total = 0
    for level in range(meta.bits, meta.cur_level - 1, -1):
        total += cost.get(level, 0)
        if total >= meta.budget:
            if level == meta.bits:
                raise ValueError("values of the highest level alone exceed the budget: use more bits")
            return level + 1
    return meta.cur_level


def shrink(syn: DistinctSynopsis, budget: int) -> DistinctSynopsis:
    """The synopsis that a build with a smaller budget and the same cap gives."""
    meta = syn.meta.with_(budget=budget)
    return DistinctSynopsis(syn.rows, syn.counts, meta).raised(choose_level(syn.counts, meta))
