"""Which synopsis answers which target."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..operators import baselines, estimate
from ..operators.synopsis import DistinctSynopsis


class Catalog:
    """Synopses by target, and one ordinary sample of the table for all other targets."""

    def __init__(self, sample: DataFrame | None = None, n_rows: int = 0) -> None:
        self.by_target: dict[tuple[str, ...], DistinctSynopsis] = {}
        self.sample, self.n_rows = sample, n_rows

    def register(self, syn: DistinctSynopsis) -> None:
        self.by_target[tuple(sorted(syn.meta.target))] = syn

    def route(self, *target: str) -> str:
        if tuple(sorted(target)) in self.by_target:
            return "synopsis"
        if self.sample is None:
            raise KeyError(f"no synopsis and no sample for {target}")
        return "sample"

    def count_distinct(self, *target: str, pred=None) -> DataFrame:
        """estimate and source; targets without a synopsis are estimated from the sample."""
        if self.route(*target) == "synopsis":
            return estimate.count_distinct(self.by_target[tuple(sorted(target))], pred).select(F.col("estimate").cast("double").alias("estimate"), F.lit("synopsis").alias("source"))
        one = self.sample.withColumns({"seed": F.lit(0), "B": F.lit(0)})
        return baselines.estimators(one, self.n_rows, list(target), pred).select(F.col("gee").alias("estimate"), F.lit("sample").alias("source"))

    def column_ndv(self, *target: str) -> int:
        """A distinct count for plan choices, from the counts alone. Catalyst's own statistics stay ANALYZE TABLE's."""
        return int(self.count_distinct(*target).first()["estimate"])

    def compare(self) -> list[tuple[str, str, str]]:
        """The trade-offs: aspect, ordinary sample, synopsis."""
        return [
            ("construction", "no full scan", "one full scan"),
            ("targets", "any", ", ".join("+".join(t) for t in self.by_target)),
            ("update cost", "one sample", f"{len(self.by_target)} synopses"),
            ("space", "one sample", f"{sum(s.meta.budget for s in self.by_target.values())} rows at most"),
            ("query time", "by the sample's size", "by the synopsis's size; others do not slow it"),
        ]
