"""Structured Streaming variants; each has a batch twin that its results must equal."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from issuetext.operators import prepare
from issuetext.plans.cartridges import Cartridge
from issuetext.sources.feeds import alerts_of

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def alert_stream(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """Alerts from a folder of event files; opened_at is a timestamp with a zone, as watermarks ask."""
    events = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(path)
    return alerts_of(events)


def apply_model(alerts: DataFrame, cartridge: Cartridge, table: DataFrame) -> DataFrame:
    """(ticket_id, issue, route): live cleaning, then a lookup in a frozen table (clean, issue, route)."""
    ready = prepare.clean_descriptions(alerts, cartridge).select("ticket_id", "clean")
    return ready.join(table, "clean", "left").select("ticket_id", "issue", F.coalesce("route", F.lit("none")).alias("route"))


def windowed_counts(alerts: DataFrame, key: str, length: str, step: str | None = None, late: str = "1 hour") -> DataFrame:
    """Tumbling or sliding counts of a key; rows later than the watermark are dropped."""
    window = F.window("opened_at", length, step) if step else F.window("opened_at", length)
    rows = alerts.withWatermark("opened_at", late).groupBy(window.alias("w"), key).agg(F.count(F.lit(1)).alias("n"))
    return rows.select(F.col("w.start").alias("opening"), key, "n")


def session_counts(alerts: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Bursts of alerts of one origin."""
    rows = alerts.withWatermark("opened_at", late).groupBy(F.session_window("opened_at", gap).alias("w"), "origin").agg(F.count(F.lit(1)).alias("n"))
    return rows.select("origin", F.col("w.start").alias("opening"), "n")


def suppress_duplicates(alerts: DataFrame, late: str = "1 day") -> DataFrame:
    """The first alert of an origin and class within the watermark."""
    return alerts.withWatermark("opened_at", late).dropDuplicatesWithinWatermark(["origin", "truth"])


def novel_descriptions(alerts: DataFrame, cartridge: Cartridge, days: int | None = None) -> DataFrame:
    """(clean, ticket_id): each cleaned text when it is first seen; state a text is a flag, kept `days` days."""
    ready = prepare.clean_descriptions(alerts, cartridge).where("clean <> ''").select("clean", "ticket_id", "opened_at")

    def first(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        best = min(((t, i) for f in frames for t, i in zip(f["opened_at"], f["ticket_id"], strict=True)), default=None)
        if best is not None and not state.exists:
            state.update((True,))
            yield pd.DataFrame({"clean": [key[0]], "ticket_id": [best[1]]})
        if days is not None:
            state.setTimeoutDuration(days * 86_400_000)

    wait = GroupStateTimeout.NoTimeout if days is None else GroupStateTimeout.ProcessingTimeTimeout
    return ready.groupBy("clean").applyInPandasWithState(first, "clean string, ticket_id string", "seen boolean", "append", wait)


def views_then_errors(spark: SparkSession, path: str, minutes: int = 10) -> DataFrame:
    """Stream-stream interval join: errors within minutes of a view by the same user."""
    read = lambda: spark.readStream.schema(EVENTS).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))
    view = read().where("event_type = 'view'").select(F.col("event_id").alias("view_id"), F.col("user_id").alias("v_user"), F.col("ts").alias("v_ts")).withWatermark("v_ts", "1 hour")
    error = read().where("event_type = 'error'").select(F.col("event_id").alias("error_id"), "user_id", "ts").withWatermark("ts", "1 hour")
    near = F.expr(f"v_user = user_id and ts > v_ts and ts <= v_ts + interval {minutes} minutes")
    return view.join(error, near).select("view_id", "error_id")


def merge_keywords(alerts: DataFrame, cartridge: Cartridge, path: str, checkpoint: str) -> StreamingQuery:
    """Running word counts: every batch writes its counts under its own number, so a replay changes nothing."""

    def add(batch: DataFrame, number: int) -> None:
        ready = prepare.clean_descriptions(batch, cartridge)
        words = ready.select(F.explode(F.array_distinct("words")).alias("word"))
        words.groupBy("word").agg(F.count(F.lit(1)).alias("freq")).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return alerts.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def refit(alerts: DataFrame, fit: Callable[[DataFrame], DataFrame], path: str, checkpoint: str) -> StreamingQuery:
    """Every batch is kept, and the model table is fitted anew on all batches so far."""

    def step(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/tickets/batch={number}")
        fit(batch.sparkSession.read.parquet(f"{path}/tickets").drop("batch")).write.mode("overwrite").parquet(f"{path}/model/version={number}")

    return alerts.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def run_to_end(rows: DataFrame, path: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run over what is there, to Parquet files, and read the result."""
    query = rows.writeStream.outputMode(mode).format("parquet").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return rows.sparkSession.read.schema(rows.schema).parquet(path)


def run_to_table(rows: DataFrame, path: str, checkpoint: str) -> DataFrame:
    """Run aggregates in complete mode over what is there; every batch is a version, the last one is read."""

    def step(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/version={number}")

    query = rows.writeStream.outputMode("complete").foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    last = query.lastProgress["batchId"] if query.lastProgress else 0
    return rows.sparkSession.read.schema(rows.schema).parquet(f"{path}/version={last}")
