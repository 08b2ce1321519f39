"""Keeping pattern counts fresh from a stream of events.

Every function takes a DataFrame of events (event_id, ts, user_id, event_type),
streaming or not: the batch form is the same plan.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

LATE = "1 hour"


def deduplicated(events: DataFrame) -> DataFrame:
    """Each event once; a stream remembers ids within the watermark only."""
    if events.isStreaming:
        return events.withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["event_id"])
    return events.dropDuplicates(["event_id"])


def _late(events: DataFrame, late: str | None) -> DataFrame:
    """A stream gets its watermark once: ``late`` is None for one that has it already."""
    return events.withWatermark("ts", late) if events.isStreaming and late else events


def tumbling(events: DataFrame, width: str = "7 days", late: str | None = LATE) -> DataFrame:
    """Events by type and window."""
    return _late(events, late).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("cnt")).select(F.col("window.start").alias("start"), "event_type", "cnt")


def sliding(events: DataFrame, width: str = "7 days", slide: str = "1 day", late: str | None = LATE) -> DataFrame:
    return _late(events, late).groupBy(F.window("ts", width, slide), "event_type").agg(F.count("*").alias("cnt")).select(F.col("window.start").alias("start"), "event_type", "cnt")


def sessions(events: DataFrame, gap: str = "6 hours", late: str | None = LATE) -> DataFrame:
    """Baskets of event types by user and session."""
    out = _late(events, late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.sort_array(F.collect_set("event_type")).alias("items"), F.count("*").alias("n_events"))
    return out.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "items", "n_events")


def with_cohort(events: DataFrame, cohorts: DataFrame) -> DataFrame:
    """Join with a static table (user_id, cohort)."""
    return events.join(cohorts, "user_id", "left")


def weekly_baskets(events: DataFrame) -> DataFrame:
    """(dataset = week, tid = user, items) of a batch of events."""
    return events.groupBy(F.date_trunc("week", "ts").cast("date").cast("string").alias("dataset"), F.col("user_id").alias("tid")).agg(F.sort_array(F.collect_set("event_type")).alias("items"))


def refresh(stream: DataFrame, count: Callable[[DataFrame], DataFrame], store: str, checkpoint: str, available_now: bool = True):
    """Write what ``count`` makes of each micro-batch under the batch's own number in ``store``.

    A batch that is handed over again after a restart replaces its own part, so
    nothing is counted twice; ``refreshed`` adds up the parts.
    """
    def once(batch: DataFrame, number: int) -> None:
        count(batch).write.mode("overwrite").parquet(f"{store}/batch={number}")

    writer = stream.writeStream.foreachBatch(once).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def refreshed(spark: SparkSession, store: str, keys: list[str]) -> DataFrame:
    """The counts (column cnt) of all batches in the store, by ``keys``."""
    return spark.read.parquet(store).groupBy(*keys).agg(F.sum("cnt").alias("cnt"))
