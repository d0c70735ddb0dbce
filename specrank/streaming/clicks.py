"""Log intake as a stream: clicks become query text, counts and facets that follow the log."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..sources.tables import log_props

SCHEMA = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
LATE = "2 hours"


def stream_events(spark: SparkSession, folder: str, pattern: str = "events*.parquet") -> DataFrame:
    events = spark.readStream.schema(SCHEMA).option("pathGlobFilter", pattern).option("recursiveFileLookup", "true").parquet(folder)
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def clicks(events: DataFrame, late: str = LATE) -> DataFrame:
    """event_id, ts, user_id, k of clicks, each event once within the watermark; later rows are dropped and counted
    in the query's progress."""
    c = log_props(events).where("event_type = 'click' and k is not null")
    return c.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def click_windows(c: DataFrame, kind: str = "tumbling") -> DataFrame:
    """start, end, n of tumbling or sliding windows, or of each user's sessions."""
    w = {"tumbling": F.window("ts", "1 hour"), "sliding": F.window("ts", "1 hour", "30 minutes"), "session": F.session_window("ts", "30 minutes")}[kind]
    keys = ["user_id"] if kind == "session" else []
    return c.groupBy(*keys, w.alias("w")).agg(F.count("*").alias("n")).select(*keys, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def views_then_clicks(events: DataFrame, within: str = "30 minutes", late: str = LATE) -> DataFrame:
    """Stream-stream join of clicks with the same user's views before them; both sides' state ends with the watermark."""
    e = log_props(events)
    v = e.where("event_type = 'view'").select(F.col("user_id").alias("vu"), F.col("event_id").alias("view_id"), F.col("ts").alias("view_ts")).withWatermark("view_ts", late)
    c = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), F.col("ts").alias("click_ts")).withWatermark("click_ts", late)
    return c.join(v, F.expr(f"user_id = vu and click_ts >= view_ts and click_ts <= view_ts + interval {within}")).select("click_id", "view_id")


def crossings(c: DataFrame, min_clicks: int = 3, keep_for_ms: int = 365 * 86_400_000) -> DataFrame:
    """k, form, clicks, once per (entity, query form) when its clicks reach the threshold.

    One counter per pair is kept; it is dropped after a year without clicks.
    """

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        before = state.get[0] if state.exists else 0
        now = before + sum(len(f) for f in frames)
        state.update((now,))
        state.setTimeoutDuration(keep_for_ms)
        if before < min_clicks <= now:
            yield pd.DataFrame({"k": [key[0]], "form": [key[1]], "clicks": [now]})

    pairs = c.select("k", (F.col("user_id") % 4).cast("int").alias("form"))
    return pairs.groupBy("k", "form").applyInPandasWithState(step, "k bigint, form int, clicks bigint", "n bigint", "append", GroupStateTimeout.ProcessingTimeTimeout)


def live_facets(c: DataFrame, sel: DataFrame, path: str, checkpoint: str):
    """Starts a query that adds each batch's facet masses to a table; sums over batches are the static facets of the clicks."""

    def add(batch: DataFrame, batch_id: int) -> None:
        m = batch.select(F.col("k").alias("entity_id")).join(sel, "entity_id").groupBy(F.substring_index("spec", "=", 1).alias("attribute")).agg(F.sum("p").alias("mass"), F.count("*").alias("n"))
        m.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")  # a repeated batch replaces its own rows

    return c.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
