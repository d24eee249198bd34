"""Uncertain objects out of event streams."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from uncertain_rank.plans.shared import shared_folder

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
LATENESS = "1 hour"


def read_events(spark: SparkSession, folder: str, glob: str = "*.parquet", files_per_trigger: int | None = None) -> DataFrame:
    """A file stream of events, with a proper timestamp."""
    reader = spark.readStream.schema(EVENTS).option("pathGlobFilter", glob)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def windowed(events: DataFrame, by: Column, lateness: str = LATENESS) -> DataFrame:
    """One uncertain object per user and window: mean value, largest deviation bound, number of reports."""
    grouped = events.withWatermark("ts", lateness).groupBy(by.alias("w"), "user_id")
    return grouped.agg(F.count(F.lit(1)).alias("n"), F.avg("value").alias("center"), F.min("value").alias("lo"), F.max("value").alias("hi")).select(
        F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "user_id", "n", F.round("center", 6).alias("center"), F.round(F.greatest(F.col("hi") - F.col("center"), F.col("center") - F.col("lo")), 6).alias("radius")
    )


def tumbling(events: DataFrame, size: str = "1 day") -> DataFrame:
    return windowed(events, F.window("ts", size))


def sliding(events: DataFrame, size: str = "1 day", step: str = "12 hours") -> DataFrame:
    return windowed(events, F.window("ts", size, step))


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    return windowed(events, F.session_window("ts", gap))


def without_repeats(events: DataFrame, lateness: str = "3650 days") -> DataFrame:
    return events.withWatermark("ts", lateness).dropDuplicatesWithinWatermark(["event_id"])


def last_reports(events: DataFrame) -> DataFrame:
    """user_id, ts, value, n: each user's latest report so far, kept in keyed state (ties: larger value)."""

    def keep(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        ts, value, n = state.get if state.exists else (-1, 0.0, 0)
        for pdf in batches:
            at = (pdf["ts"] - pd.Timestamp(0)) // pd.Timedelta(microseconds=1)
            n += len(pdf)
            for t, v in zip(at, pdf["value"], strict=True):
                ts, value = max((ts, value), (int(t), float(v)))
        state.update((ts, value, n))
        yield pd.DataFrame({"user_id": [key[0]], "ts": [ts], "value": [value], "n": [n]})

    rows = events.select("user_id", "ts", "value")
    return rows.groupBy("user_id").applyInPandasWithState(keep, "user_id long, ts long, value double, n long", "ts long, value double, n long", "update", GroupStateTimeout.NoTimeout)


def grown(reports: DataFrame, now: Column, speed: float, least: float = 0.0) -> DataFrame:
    """Radius of a last known position: how far it may have moved since (``ts`` in microseconds)."""
    hours = (now - F.col("ts")) / 3.6e9
    return reports.withColumn("radius", F.lit(least) + F.lit(speed) * F.greatest(hours, F.lit(0.0)))


def run_to_table(stream: DataFrame, mode: str = "append", then: Callable[[], None] | None = None) -> DataFrame:
    """Runs what there is to its end and gives the result as a batch table in the shared folder.

    ``then`` may bring more input; the stream goes on from its checkpoint (append mode).
    In append mode the sink is a file sink; in complete and update mode each batch is a
    file set of its own, and the last (complete) or all of them (update) are read.
    """
    spark = stream.sparkSession
    base = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True)
    if mode == "append":
        writer = writer.format("parquet").option("path", f"{base}/out")
        writer.start().awaitTermination()
        if then:
            then()
            writer.start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")
    seen: list[int] = []

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/batch={number}")
        seen.append(number)

    writer.foreachBatch(put).start().awaitTermination()
    paths = [f"{base}/out/batch={n}" for n in (seen[-1:] if mode == "complete" else seen)]
    return spark.read.schema(stream.schema).parquet(*paths)


def rerank_each_batch(stream: DataFrame, answer: Callable[[DataFrame, int], None], checkpoint: str):
    """Calls ``answer`` with each batch of fresh objects, to be ranked as a batch job."""
    return stream.writeStream.outputMode("update").option("checkpointLocation", checkpoint).foreachBatch(answer).trigger(availableNow=True).start()
