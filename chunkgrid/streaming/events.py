"""Events as a stream of cells: windows with a watermark, upserts of chunk counts, stateful sums per chunk."""

from __future__ import annotations

from collections.abc import Iterable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from chunkgrid.sources.datasets import whole_div

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A folder of Parquet files as a stream; event time carries a zone from here on, UTC."""
    rows = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def windowed(events: DataFrame, length: str = "1 day", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """Counts by window and type; rows later than the watermark are left out."""
    span = F.window("ts", length, slide) if slide else F.window("ts", length)
    return events.withWatermark("ts", late).groupBy(span.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def chunk_of(events: DataFrame) -> DataFrame:
    return events.withColumn("chunk_id", whole_div(F.date_diff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")), 8))


def chunk_sums(events: DataFrame) -> DataFrame:
    """chunk_id, n, total so far: a small state for each chunk, kept across batches."""

    def step(key: tuple, frames: Iterable[pd.DataFrame], state: GroupState) -> Iterable[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0)
        for f in frames:
            n, total = n + len(f), total + int((f["value"] * 100).round().sum())
        state.update((n, total))
        yield pd.DataFrame({"chunk_id": [key[0]], "n": [n], "total": [total]})

    return chunk_of(events).select("chunk_id", "value").groupBy("chunk_id").applyInPandasWithState(step, "chunk_id long, n long, total long", "n long, total long", "update", GroupStateTimeout.NoTimeout)


def upsert_counts(events: DataFrame, target: str, checkpoint: str):  # noqa: ANN201
    """Counts a batch and chunk are written under the batch's number, so that a repeated batch replaces itself."""

    def write(batch: DataFrame, number: int) -> None:
        chunk_of(batch).groupBy("chunk_id").agg(F.count("*").alias("n")).write.mode("overwrite").parquet(f"{target}/batch={number}")

    return events.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
