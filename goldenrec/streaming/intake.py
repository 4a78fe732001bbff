"""Streaming: intake of versions with incremental golden records, window reports, sessions and publish/subscribe.

The version store holds the state, not the operator: a late version is an ordinary bitemporal row and never dropped.
Watermarks bound window reports only. Batches are idempotent: a replayed batch overwrites its own folder.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from goldenrec.plans.rewrites import checked_broadcast


def stream_versions(spark: SparkSession, path: str, schema: T.StructType, per_trigger: int = 1) -> DataFrame:
    """A stream of rows from Parquet files as they arrive."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)


def append_batches(stream: DataFrame, store: str, checkpoint: str, on_batch: Callable[[DataFrame, DataFrame, int], None] | None = None):
    """Append each micro-batch to the store under its own id and hand on what it touched; returns the query."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{store}/batch={batch_id}")
        if on_batch:
            saved = batch.sparkSession.read.schema(batch.schema).parquet(f"{store}/batch={batch_id}")
            on_batch(saved, saved.select("golden_id").distinct(), batch_id)

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def _timed(events: DataFrame, late: str) -> DataFrame:
    """With a watermark on ``ts``, which has to be a timestamp with time zone for that."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def window_report(events: DataFrame, late: str = "1 hour", width: str = "1 day", slide: str | None = None) -> DataFrame:
    """(start, end, event_type, n, value_cents) per tumbling or sliding window; rows later than ``late`` are not reported."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    out = _timed(events, late).groupBy(w, "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum(F.floor(F.col("value") * 100 + 0.5).cast("long")).alias("value_cents"))
    return out.select(F.col("window.start").alias("start"), F.col("window.end").alias("end"), "event_type", "n", "value_cents")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    out = _timed(events, late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return out.select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


def once(events: DataFrame, key: str = "event_id", late: str = "1 hour") -> DataFrame:
    """Each key once within the watermark."""
    return _timed(events, late).dropDuplicatesWithinWatermark([key])


def attributed(purchases: DataFrame, clicks: DataFrame, within: str = "1 hour") -> DataFrame:
    """Purchases with the user's clicks shortly before: a stream-stream interval join with bounded state."""
    p, c = _timed(purchases, within).alias("p"), _timed(clicks, within).alias("c")
    near = (F.col("p.user_id") == F.col("c.user_id")) & (F.col("c.ts") <= F.col("p.ts")) & (F.col("c.ts") >= F.col("p.ts") - F.expr(f"interval {within}"))
    return p.join(c, near).select(F.col("p.user_id"), F.col("p.event_id").alias("purchase_id"), F.col("c.event_id").alias("click_id"))


def subscribe(changes: DataFrame, subscriptions: DataFrame, topic: str = "event_type", value: str = "value") -> DataFrame:
    """Changes for each subscriber: (subscriber, topic, min_value) rows decide; works on batches and streams alike."""
    s = subscriptions.select("subscriber", F.col("topic").alias("topic_"), "min_value")
    return changes.join(checked_broadcast(s), (F.col(topic) == F.col("topic_")) & (F.col(value) >= F.col("min_value"))).drop("topic_", "min_value")


def running_totals(events: DataFrame) -> DataFrame:
    """(user_id, n, value_cents) per user, kept in operator state: the low-latency form for small per-key state."""

    def fold(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0)
        for b in batches:
            n, total = n + len(b), total + int((b["value"] * 100 + 0.5).apply(int).sum())
        state.update((n, total))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "value_cents": [total]})

    out, kept = "user_id long, n long, value_cents long", "n long, total long"
    return events.groupBy("user_id").applyInPandasWithState(fold, out, kept, "update", GroupStateTimeout.NoTimeout)
