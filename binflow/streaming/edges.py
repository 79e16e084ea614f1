"""Streams of events as edges. Every function takes batch or streaming frames alike; ``timed`` must come first on a
stream, as event times arrive without a zone."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, files_per_batch: int = 1) -> DataFrame:
    """A stream over Parquet files that arrive in a folder."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


def timed(events: DataFrame, late: str | None = None) -> DataFrame:
    """Event time with a zone; with ``late`` also a watermark."""
    e = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return e.withWatermark("ts", late) if late else e


def tumbling(events: DataFrame, size: str = "1 day", users: int = 16) -> DataFrame:
    """start, bin_id, n: events of a window in each range of users."""
    w = F.window("ts", size)
    return events.groupBy(w.alias("w"), F.expr(f"user_id div {users}").alias("bin_id")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "bin_id", "n")


def sliding(events: DataFrame, size: str = "2 days", step: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", size, step).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def with_rank(events: DataFrame, ranks: DataFrame) -> DataFrame:
    """Events beside their user's score (a static snapshot)."""
    return events.join(ranks.withColumnRenamed("vid", "user_id"), "user_id")


def deduplicated(events: DataFrame) -> DataFrame:
    """One event for each (user, type, value) within the watermark's delay."""
    return events.dropDuplicatesWithinWatermark(["user_id", "event_type", "value"])


def within_hours(events: DataFrame, hours: int) -> DataFrame:
    """(first_id, next_id): later events of the same user within some hours. Users' time is cut into slots of that length, so a
    pair lies in one slot or in neighbouring ones: an equality join on (user, slot)."""
    slot = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / (hours * 3_600_000_000))
    a = events.select(F.col("event_id").alias("first_id"), "user_id", F.col("ts").alias("_a"), F.explode(F.array(slot, slot + 1)).alias("_slot"))
    b = events.select(F.col("event_id").alias("next_id"), "user_id", F.col("ts").alias("_b"), slot.alias("_slot"))
    return a.join(b, ["user_id", "_slot"]).where((F.col("_b") > F.col("_a")) & (F.col("_b") <= F.col("_a") + F.expr(f"interval {hours} hours"))).select("first_id", "next_id")


def follow_ups(views: DataFrame, errors: DataFrame, hours: int = 1) -> DataFrame:
    """Stream-stream interval join: an error of a user within some hours after a view. Both sides carry watermarks."""
    v = views.select(F.col("event_id").alias("view_id"), F.col("user_id").alias("vu"), F.col("ts").alias("vt"))
    e = errors.select(F.col("event_id").alias("error_id"), F.col("user_id").alias("eu"), F.col("ts").alias("et"))
    return v.join(e, F.expr(f"vu = eu AND et > vt AND et <= vt + interval {hours} hours")).select("view_id", "error_id")


def running_degrees(events: DataFrame, users: int = 64) -> DataFrame:
    """bin_id, user_id, n after each micro-batch: a bin's state is its slice of counts (one state row for each bin)."""
    from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

    class Counts(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.counts = handle.getMapState("counts", "user_id long", "n long")

        def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
            seen: dict[int, int] = {}
            for part in rows:
                for u, n in part["user_id"].value_counts().items():
                    seen[int(u)] = seen.get(int(u), 0) + int(n)
            for u, n in seen.items():
                n += self.counts.getValue((u,))[0] if self.counts.containsKey((u,)) else 0
                self.counts.updateValue((u,), (n,))
                seen[u] = n
            yield pd.DataFrame({"bin_id": [key[0]] * len(seen), "user_id": list(seen), "n": list(seen.values())})

        def close(self) -> None:
            pass

    binned = events.withColumn("bin_id", F.expr(f"user_id div {users}"))
    return binned.groupBy("bin_id").transformWithStateInPandas(Counts(), "bin_id long, user_id long, n long", "Update", "None")


def rerank_each_batch(events: DataFrame, rerank: Callable[[DataFrame, int], None], checkpoint: str):
    """Calls ``rerank(edges of the batch, batch id)`` for every micro-batch (warm starts are the callee's business)."""
    return events.writeStream.foreachBatch(rerank).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
