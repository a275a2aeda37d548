"""Provenance over a stream of events (an extension: the batch methods carry over where answers are never taken back).

Monotone patterns keep polynomials that only grow. Windowed sums have the marked sum of their sources, closed by a watermark; events that
come too late are left out of it and reported. A difference is an outer join with a watermark, as its answers may be taken back otherwise.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """Events from Parquet files as they arrive, with their source."""
    stream = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return stream.withColumn("src", F.concat(F.lit("e:"), F.col("event_id").cast("string")))


def window_lineage(events: DataFrame, window: str = "1 day", slide: str | None = None, late: str = "1 day", keys: tuple[str, ...] = ("event_type",)) -> DataFrame:
    """Tumbling or sliding windows: value, count and the marked sum of sources."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    marked = events.withWatermark("ts", late) if events.isStreaming else events
    out = marked.groupBy(w.alias("w"), *keys).agg(F.sum("value").alias("total"), F.count(F.lit(1)).alias("n"), F.array_sort(F.collect_set("src")).alias("sources"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *keys, "total", "n", F.concat(F.lit("delta("), F.array_join("sources", " + "), F.lit(")")).alias("poly"))


def session_lineage(events: DataFrame, gap: str = "2 hours", late: str = "1 day") -> DataFrame:
    """A user's sessions with the lineage of each."""
    marked = events.withWatermark("ts", late) if events.isStreaming else events
    out = marked.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"), F.array_sort(F.collect_set("src")).alias("sources"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n", "sources")


def pattern_with_static(events: DataFrame, customers: DataFrame) -> DataFrame:
    """did(u, e) joined with static facts (c, segment, csrc): each event gives a monomial that later events never change."""
    joined = events.join(customers, events["user_id"] == customers["c"])
    return joined.select("c", "segment", "event_type", F.array_join(F.array_sort(F.array("src", "csrc")), "*").alias("poly"))


def followed_by(events: DataFrame, first: str, then: str, within: str = "1 hour", late: str = "2 hours", outer: bool = False) -> DataFrame:
    """``first`` events with a ``then`` event of the same user at most ``within`` later. ``outer`` keeps those without one: the difference, settled by the watermark."""
    a = events.where(F.col("event_type") == first).select(F.col("user_id").alias("u"), F.col("ts").alias("t1"), F.col("src").alias("s1"))
    b = events.where(F.col("event_type") == then).select(F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("src").alias("s2"))
    if events.isStreaming:
        a, b = a.withWatermark("t1", late), b.withWatermark("t2", late)
    on = F.expr(f"u = u2 AND t2 >= t1 AND t2 <= t1 + interval {within}")
    met = a.join(b, on, "leftOuter" if outer else "inner")
    return met.select("u", "t1", F.when(F.col("s2").isNull(), F.concat(F.lit("("), F.col("s1"), F.lit(" - 0)"))).otherwise(F.array_join(F.array_sort(F.array("s1", "s2")), "*")).alias("poly"))


def running_counts(events: DataFrame) -> DataFrame:
    """Bag values kept in state: for each user and event type, how many sources so far; repeated event ids are dropped within the watermark first."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n = state.get[0] if state.exists else 0
        n += sum(len(b) for b in batches)
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "event_type": [key[1]], "k": [n]})

    once = events.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["src"])
    return once.groupBy("user_id", "event_type").applyInPandasWithState(update, "user_id long, event_type string, k long", "n long", "update", GroupStateTimeout.NoTimeout)


def late_sources(batch: DataFrame, watermark: str) -> DataFrame:
    """Sources of a batch that a watermark (a timestamp) would shut out."""
    return batch.where(F.col("ts") < F.lit(watermark).cast("timestamp")).select("src", "ts")
