"""Live profiles: travel costs measured by events, as windows over a stream, and the batch twins of the same queries."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..schema import EVENT_PROPS, EVENTS


def read_events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def cost(value="value"):
    """5 to 100, as in the ring's profiles."""
    return F.least(F.lit(95).cast("long"), F.floor(value)) + 5


def live_profile(events: DataFrame, slot: str = "1 hour", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """slot start, user, mean and greatest cost per tumbling (or sliding) window; works on streams and tables."""
    dated = events.withWatermark("ts", late) if events.isStreaming else events
    w = F.window("ts", slot, slide) if slide else F.window("ts", slot)
    return dated.groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("n"), F.max(cost()).alias("c")).select(
        F.col("w.start").alias("slot"), "user_id", "n", "c"
    )


def speed_by_hour(events: DataFrame) -> DataFrame:
    """hour, events, kinds (distinct), mean cost, median cost, sum of the props' counter."""
    k = F.from_json("props", EVENT_PROPS)["k"]
    return events.groupBy(F.hour("ts").cast("long").alias("hour")).agg(
        F.count("*").alias("n"), F.count_distinct("event_type").alias("kinds"), F.sum(cost()).alias("sum_c"),
        F.percentile(cost(), 0.5).alias("median_c"), F.sum(k.cast("long")).alias("sum_k"),
    )


def sessions(events: DataFrame, gap: str = "6 hours", late: str = "1 hour") -> DataFrame:
    """Trips: a user's events with gaps under ``gap``."""
    dated = events.withWatermark("ts", late) if events.isStreaming else events
    return dated.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(
        "user_id", F.col("w.start").alias("started"), F.col("w.end").alias("ended"), "n"
    )


def late_rows(events: DataFrame, order: str = "event_id", allowed_seconds: int = 3600) -> DataFrame:
    """Rows that come, in arrival order, more than ``allowed_seconds`` behind the latest instant seen: what a watermark may drop.

    The running maximum runs within blocks of the arrival order, seeded by the blocks before, so no task sees the whole table.
    Rows that arrive at once are taken by event_id.
    """
    from pyspark.sql.window import Window

    rows = events.select("event_id", F.col(order).alias("o"), F.unix_timestamp("ts").alias("s")).withColumn("block", F.floor(F.col("o") / 1000))
    top = rows.groupBy("block").agg(F.max("s").alias("top"))
    before = Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    top = top.select("block", F.max("top").over(before).alias("seen"))
    inside = Window.partitionBy("block").orderBy("o", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.join(top, "block").withColumn("seen", F.greatest("seen", F.max("s").over(inside)))
    return rows.where(F.col("s") < F.col("seen") - allowed_seconds).select("event_id", F.col("s").alias("second"), (F.col("seen") - F.col("s")).alias("behind"))


def dedup(events: DataFrame, late: str = "1 hour") -> DataFrame:
    if not events.isStreaming:
        return events.dropDuplicates(["event_id"])
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def with_edges(events: DataFrame, edges: DataFrame) -> DataFrame:
    """Stream-static join: the edges whose profile an event changes."""
    return events.join(edges.select(F.col("profile_id").alias("user_id"), "src", "dst"), "user_id")


def match_trips(departures: DataFrame, arrivals: DataFrame, within: str = "2 hours", late: str = "1 hour") -> DataFrame:
    """Stream-stream join of two event kinds of a user, an arrival within ``within`` of a departure."""
    d = departures.select("user_id", F.col("ts").alias("left_at"))
    a = arrivals.select(F.col("user_id").alias("_u"), F.col("ts").alias("there_at"))
    if departures.isStreaming:
        d, a = d.withWatermark("left_at", late), a.withWatermark("there_at", late)
    on = (F.col("user_id") == F.col("_u")) & (F.col("there_at") > F.col("left_at")) & (F.col("there_at") <= F.col("left_at") + F.expr(f"INTERVAL {within}"))
    return d.join(a, on).select("user_id", "left_at", "there_at")


class LastCost(StatefulProcessor):
    """Per user: number of events, last cost and least cost so far; forgotten after an hour without events."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("costs", "n long, last long, least long", ttlDurationMs=3_600_000)

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        n, last, least = self.state.get() if self.state.exists() else (0, 0, 10**9)
        for pdf in rows:
            c = pdf["value"].clip(upper=95).astype("int64") + 5
            n, last, least = n + len(c), int(c.iloc[-1]), min(least, int(c.min()))
        self.state.update((n, last, least))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "last": [last], "least": [least]})

    def close(self) -> None:
        pass


def profile_state(events: DataFrame) -> DataFrame:
    """Keyed state over a stream, one row per user and batch."""
    return events.select("user_id", "value").groupBy("user_id").transformWithStateInPandas(
        statefulProcessor=LastCost(), outputStructType="user_id long, n long, last long, least long", outputMode="Update", timeMode="ProcessingTime"
    )


def publish(profile: DataFrame, path: str, checkpoint: str):
    """Writes each batch of changed slots as a new version; a version is written once, however often its batch is retried."""

    def write(batch: DataFrame, version: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/version={version}")

    return profile.writeStream.outputMode("update").option("checkpointLocation", checkpoint).foreachBatch(write).trigger(availableNow=True).start()
