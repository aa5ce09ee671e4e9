"""Reports over sessions: whole sessions are kept, fields are derived by session, totals are scaled."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from .synopsis import DistinctSynopsis

GAP_HOURS = 6


def sessions(events: DataFrame, gap_hours: int = GAP_HOURS) -> DataFrame:
    """events with session: the user and the number of the run without a gap of gap_hours. To be stored before sampling."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    pause = (F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.lag("ts").over(w).cast("timestamp"))) >= gap_hours * 3600 * 1_000_000
    run = F.sum(F.when(pause, 1).otherwise(0)).over(w.rowsBetween(Window.unboundedPreceding, 0))
    return events.withColumn("session", F.concat_ws("-", F.col("user_id").cast("string"), run.cast("string")))


def coarse(c: Column) -> Column:
    """Doubles cut to multiples of 2^-20, which add up without a loss in any order; 2^32 and above stay as they are."""
    return F.when(F.abs(c) < float(1 << 32), F.rint(c * float(1 << 20)) / float(1 << 20)).otherwise(c)


def fine(c: Column) -> Column:
    """What ``coarse`` cuts off: so small that the order of adding does not show in the sum of both."""
    return F.when(F.abs(c) < float(1 << 32), c - coarse(c)).when(c.isNotNull(), F.lit(0.0))


def exact_sum(c: Column) -> Column:
    return F.sum(coarse(c)) + F.sum(fine(c))


def exact_mean(c: Column) -> Column:
    return exact_sum(c) / F.count(c)


def per_session(rows: DataFrame, *extra) -> DataFrame:
    """A row for each session with its derived fields."""
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    first_buy = F.min(F.when(F.col("event_type") == "purchase", micros))
    bought = F.when(F.col("event_type") == "purchase", F.col("value").cast("double"))
    return rows.groupBy("session").agg(
        F.count(F.lit(1)).alias("n"),
        F.min(micros).alias("began"),
        ((F.max(micros) - F.min(micros)) / 1e6).alias("seconds"),
        F.max(F.when(F.col("event_type") == "error", 1).otherwise(0)).alias("has_error"),
        F.max(F.when(F.col("event_type") == "purchase", 1).otherwise(0)).alias("has_purchase"),
        exact_sum(bought).alias("bought"),
        F.sum(coarse(bought)).alias("bought_coarse"),
        F.sum(fine(bought)).alias("bought_fine"),
        ((first_buy - F.min(micros)) / 1e6).alias("to_purchase"),
        *extra,
    )


FIELDS = ["sessions", "events", "mean_events", "mean_seconds", "max_seconds", "error_share", "purchase_share", "mean_bought", "mean_to_purchase"]


def fields(per: DataFrame, scale: float = 1, keys: tuple[str, ...] = ()) -> DataFrame:
    """keys, field, value. Counts and sums are scaled; means, shares are not; a maximum is a lower bound."""
    got = per.groupBy(*keys).agg(
        (F.count(F.lit(1)) * F.lit(float(scale))).alias("sessions"),
        (F.sum("n") * F.lit(float(scale))).alias("events"),
        F.avg("n").alias("mean_events"),
        exact_mean(F.col("seconds")).alias("mean_seconds"),
        F.max("seconds").cast("double").alias("max_seconds"),
        F.avg("has_error").alias("error_share"),
        F.avg("has_purchase").alias("purchase_share"),
        ((F.sum("bought_coarse") + F.sum("bought_fine")) / F.count("bought")).alias("mean_bought"),  # rounded once, not by session
        exact_mean(F.col("to_purchase")).alias("mean_to_purchase"),
    )
    return got.unpivot(list(keys), FIELDS, "field", "value")


def by_session(syn: DistinctSynopsis) -> DataFrame:
    return fields(per_session(syn.rows), syn.scale)


def exact_report(events_with_sessions: DataFrame) -> DataFrame:
    return fields(per_session(events_with_sessions))


def row_sample_report(sample: DataFrame, n: int) -> DataFrame:
    """From an ordinary row sample: its sessions are in pieces, which no factor mends."""
    r = sample.count()
    return fields(per_session(sample), n / max(r, 1))


def time_of_day(rows: DataFrame, scale: float = 1) -> DataFrame:
    """By the hour in which a session begins."""
    per = per_session(rows).withColumn("hour", F.hour(F.timestamp_micros("began")))
    return fields(per, scale, ("hour",)).where(F.col("field").isin("sessions", "mean_events", "mean_seconds", "error_share"))


def by_window(rows: DataFrame, scale: float = 1, width: str = "1 hour") -> DataFrame:
    """Events and distinct sessions for each window of the event time."""
    got = rows.groupBy(F.window("ts", width)).agg((F.countDistinct("session") * F.lit(scale)).alias("sessions"))
    return got.select(F.date_format(F.col("window.start"), "yyyy-MM-dd HH:mm:ss").alias("start"), "sessions")
