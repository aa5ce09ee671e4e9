"""Synopses kept up to date by a stream of events."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, functions as F

from ..operators import maintain
from ..operators.build import two_phase
from ..operators.merge import merge
from ..operators.synopsis import DistinctSynopsis
from ..sources import store


def maintain_stream(stream: DataFrame, path: str, checkpoint: str, **trigger):
    """Adds each micro-batch to the stored synopsis. A batch that comes again is known by its number and left out."""

    def one(batch: DataFrame, batch_id: int) -> None:
        syn = store.load(batch.sparkSession, path)
        if batch_id <= syn.meta.last_batch_id:
            return
        after = maintain.insert(syn, batch, batch_id)
        store.save(after, path)
        maintain.release(after)

    return stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def panes(df: DataFrame, ts: str, width: str, build) -> dict[str, DistinctSynopsis]:
    """A synopsis for each tumbling window; late rows go to their own window. build: DataFrame to synopsis, same hash."""
    marked = df.withColumn("_window", F.window(ts, width)).withColumn("_pane", F.col("_window.start").cast("string")).drop("_window")
    starts = [r[0] for r in marked.select("_pane").distinct().orderBy("_pane").collect()]
    return {s: build(marked.where(F.col("_pane") == s).drop("_pane")) for s in starts}


def sliding(by_pane: dict[str, DistinctSynopsis], names: list[str]) -> DistinctSynopsis:
    """A longer window as the union of its panes."""
    return merge(*[by_pane[n] for n in names])


def windowed_counts(stream: DataFrame, ts: str = "ts", width: str = "1 hour", lateness: str = "2 hours") -> DataFrame:
    """Events by window and type, with a watermark; times without a zone are taken as UTC."""
    return stream.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, lateness).groupBy(F.window(ts, width), "event_type").count()


def deduplicated(stream: DataFrame, key: str = "event_id", ts: str = "ts", lateness: str = "2 hours") -> DataFrame:
    """Each event once, also if the feed repeats it within the lateness."""
    return stream.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, lateness).dropDuplicatesWithinWatermark([key])


def enriched(stream: DataFrame, static: DataFrame, key: str, static_key: str) -> DataFrame:
    return stream.join(static, F.col(key) == F.col(static_key), "left")


def rebuilt(parts: list[DataFrame], *args) -> DistinctSynopsis:
    """One build over all parts: what any way of batching must equal."""
    return two_phase(reduce(lambda a, b: a.unionByName(b), parts), *args)
