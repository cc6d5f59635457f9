"""Recipes that arrive as a stream: staging for batch runs, inline dedup, completeness, restore rates."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery
from pyspark.sql.types import LongType, StructField, StructType


def stage_recipes(stream: DataFrame, path: str, checkpoint: str, ts: str | None = None, delay_seconds: int = 0, late_path: str | None = None) -> StreamingQuery:
    """Append parts to a staging folder, once for each micro-batch however often it is repeated; a batch run admits complete files.

    With ts, parts that are more than delay_seconds older than the newest of earlier batches go to late_path instead, which
    the next run takes up: they are not lost. How far time has come is read from what earlier batches staged, so that a
    restarted query splits a repeated batch as before.
    """

    def put(batch: DataFrame, batch_id: int) -> None:
        if ts is None:
            batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")
            return
        spark = batch.sparkSession
        seen = staged(spark, path, batch.schema, batch_id).agg(F.max(ts)).first()[0] if batch_id else None
        split = (batch, batch.limit(0)) if seen is None else split_late(batch, ts, F.lit(seen) - F.make_dt_interval(secs=F.lit(delay_seconds)))
        for part, where in zip(split, (path, late_path), strict=True):
            part.write.mode("overwrite").parquet(f"{where}/batch={batch_id}")

    return stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def staged(spark: SparkSession, path: str, schema: StructType | None = None, before: int | None = None) -> DataFrame:
    """What is staged; with before, by earlier batches than that."""
    reader = spark.read.option("basePath", path)
    if schema is not None:
        reader = reader.schema(StructType([*schema.fields, StructField("batch", LongType())]))
    rows = reader.parquet(f"{path}/batch=*")
    return (rows if before is None else rows.where(F.col("batch") < before)).drop("batch")


def inline_dedup(stream: DataFrame) -> DataFrame:
    """Each block once, as it first arrives: state grows with all blocks there are."""
    return stream.dropDuplicates(["fp"])


def inline_dedup_bounded(stream: DataFrame, ts: str, within: str) -> DataFrame:
    """Each block once within a time of its first arrival: bounded state, repeats later on."""
    return stream.withWatermark(ts, within).dropDuplicatesWithinWatermark(["fp"])


def split_late(stream_batch: DataFrame, ts: str, watermark) -> tuple[DataFrame, DataFrame]:
    """(in time, late): late parts go to the next run's table and are not lost."""
    late = F.col(ts) < watermark
    return stream_batch.where(~late), stream_batch.where(late)


class PartCounter(StatefulProcessor):
    """Counts a file's parts and says when all have arrived; with give_up, what stays incomplete for after_ms is given up."""

    def __init__(self, give_up: bool, after_ms: int):
        self.give_up, self.after_ms = give_up, after_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.state = handle.getValueState("parts", "n bigint, declared bigint")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        n, declared = self.state.get() if self.state.exists() else (0, 0)
        for pdf in rows:
            n += len(pdf)
            declared = max(declared, int(pdf["declared"].max()))
        if n >= declared:
            self.state.clear()
            yield pd.DataFrame({"file_id": [key[0]], "parts": [n], "complete": [True]})
        else:
            self.state.update((n, declared))
            if self.give_up:
                self.handle.registerTimer(timerValues.getCurrentProcessingTimeInMs() + self.after_ms)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        n = self.state.get()[0] if self.state.exists() else 0
        self.state.clear()
        yield pd.DataFrame({"file_id": [key[0]], "parts": [n], "complete": [False]})

    def close(self) -> None:
        pass


def complete_files(stream: DataFrame, give_up: bool = True, after_ms: int = 86_400_000) -> DataFrame:
    """(file_id, parts, complete) when a file's parts (file_id, declared) have all arrived. Needs the RocksDB state store.
    With give_up a file that is not complete after_ms after a part is given up: complete is false.

    A query with timers of processing time (give_up) does not end by itself with the trigger availableNow.
    """
    mode = "processingTime" if give_up else "none"
    return stream.groupBy("file_id").transformWithStateInPandas(PartCounter(give_up, after_ms), outputStructType="file_id string, parts bigint, complete boolean", outputMode="update", timeMode=mode)


def restores_after_arrivals(restores: DataFrame, arrivals: DataFrame, within: str, late: str = "1 hour") -> DataFrame:
    """(restore_id, arrival_id): restores with their user's arrivals at most so long before. Both: ts, user_id, event_id.
    State holds what may still meet: both sides have watermarks (rows come at most `late` after newer ones, else they are
    left out) and the join bounds their times."""
    v = restores.withWatermark("ts", late).select(F.col("ts").alias("v_ts"), F.col("user_id").alias("v_user"), F.col("event_id").alias("restore_id"))
    c = arrivals.withWatermark("ts", late).select(F.col("ts").alias("c_ts"), F.col("user_id").alias("c_user"), F.col("event_id").alias("arrival_id"))
    near = (F.col("c_ts") <= F.col("v_ts")) & (F.col("c_ts") >= F.col("v_ts") - F.expr(f"interval {within}"))
    return v.join(c, (F.col("v_user") == F.col("c_user")) & near).select("restore_id", "arrival_id")


def restore_counts(events: DataFrame, ts: str, key: str, size: str, slide: str | None = None) -> DataFrame:
    """Restores by key and window, tumbling or sliding: (w_start, key, restores). Batch and stream alike."""
    w = F.window(ts, size, slide) if slide else F.window(ts, size)
    return events.groupBy(w.alias("w"), key).agg(F.count(F.lit(1)).alias("restores")).select(F.col("w.start").alias("w_start"), key, "restores")


def restore_sessions(events: DataFrame, ts: str, key: str, gap: str) -> DataFrame:
    """Runs of restores of a key with no longer gap between them."""
    w = F.session_window(ts, gap)
    return events.groupBy(w.alias("w"), key).agg(F.count(F.lit(1)).alias("restores")).select(F.col("w.start").alias("w_start"), key, "restores")


def run_to_memory(df: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and return its output, which the driver holds; for tests and small results."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def run_to_files(df: DataFrame, path: str, checkpoint: str) -> DataFrame:
    """Run a stream over what is there and return its appended output, written by the tasks: none of it passes the driver.

    State is kept by RocksDB on the executors' disks, as it may be larger than their heaps.
    """
    spark = df.sparkSession
    conf, provider = "spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
    before = spark.conf.get(conf, None)
    spark.conf.set(conf, provider)
    try:
        df.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    finally:
        if before is None:
            spark.conf.unset(conf)
        else:
            spark.conf.set(conf, before)
    return spark.read.schema(df.schema).parquet(path)
