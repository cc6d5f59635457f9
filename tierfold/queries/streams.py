"""The streaming surface, run over the given tables as batches of a stream or as its batch equivalent."""

from __future__ import annotations

import time
import uuid

from pyspark.sql import functions as F

from tierfold.functions.chunking import hexed
from tierfold.pricing import price_book
from tierfold.queries.registry import query
from tierfold.sources import fixtures as X
from tierfold.sources.fixtures import with_ctes
from tierfold.sources.scratch import scratch
from tierfold.streaming import arrivals as A

VIEWS = "FROM events WHERE event_type = 'view'"


@query("stream_staging_equals_batch", with_ctes("raw", "SELECT file_id, block_no, fp FROM raw"))
def _(spark, sf):
    """Recipes written as files, read as a stream, staged once by micro-batch."""
    source, stage, checkpoint = scratch(spark), scratch(spark), scratch(spark)
    rows = X.doc_recipes(spark, sf).select("file_id", "block_no", "fp")
    rows.write.parquet(source)
    A.stage_recipes(spark.readStream.schema(rows.schema).parquet(source), stage, checkpoint).awaitTermination()
    return A.staged(spark, stage).select("file_id", "block_no", hexed("fp").alias("fp"))


@query("stream_inline_dedup", with_ctes("raw", "SELECT DISTINCT fp FROM raw"))
def _(spark, sf):
    source = scratch(spark)
    rows = X.doc_recipes(spark, sf).select("file_id", "block_no", "fp")
    rows.write.parquet(source)
    stream = spark.readStream.schema(rows.schema).parquet(source)
    return A.run_to_files(A.inline_dedup(stream).select("fp"), scratch(spark), scratch(spark)).select(hexed("fp").alias("fp"))


def views(spark, sf):
    """Restores as a stream: the events as files, one file a trigger."""
    source = scratch(spark)
    rows = X.table(spark, sf, "events").where("event_type = 'view'").select(F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_id")
    rows.repartitionByRange(4, "ts").write.parquet(source)
    return spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(source)


def windows(df):
    """What a stream of windows has counted in the end, with times as the table has them."""
    return A.run_to_memory(df, f"windows_{uuid.uuid4().hex}", "complete").withColumn("w_start", F.col("w_start").cast("timestamp_ntz"))


@query("stream_tumbling", f"SELECT time_bucket(INTERVAL 1 DAY, ts) AS w_start, user_id, count(*) AS restores {VIEWS} GROUP BY 1, 2")
def _(spark, sf):
    return windows(A.restore_counts(views(spark, sf), "ts", "user_id", "1 day"))


@query("stream_sliding", f"SELECT time_bucket(INTERVAL 1 DAY, ts) - to_days(k) AS w_start, user_id, count(*) AS restores FROM (SELECT ts, user_id, unnest([0, 1, 2]) AS k {VIEWS}) GROUP BY 1, 2")
def _(spark, sf):
    return windows(A.restore_counts(views(spark, sf), "ts", "user_id", "3 days", "1 day"))


@query("stream_session", f"SELECT min(ts) AS w_start, user_id, count(*) AS restores FROM (SELECT *, sum(CASE WHEN gap THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT ts, user_id, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) >= INTERVAL 6 HOUR, true) AS gap {VIEWS})) GROUP BY user_id, s")
def _(spark, sf):
    return windows(A.restore_sessions(views(spark, sf), "ts", "user_id", "6 hours"))


@query("stream_interval_join", "SELECT v.event_id AS restore_id, c.event_id AS arrival_id FROM events v JOIN events c ON v.user_id = c.user_id AND v.event_type = 'view' AND c.event_type = 'click' AND c.ts BETWEEN v.ts - INTERVAL 1 HOUR AND v.ts")
def _(spark, sf):
    """Restores with the recipe parts of their user that arrived in the hour before, both as streams."""
    source = scratch(spark)
    rows = X.table(spark, sf, "events").where("event_type = 'click'").select(F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_id")
    rows.repartitionByRange(4, "ts").write.parquet(source)
    arrivals = spark.readStream.schema(rows.schema).parquet(source)
    return A.run_to_memory(A.restores_after_arrivals(views(spark, sf), arrivals, "1 hour", "31 days"), f"joined_{uuid.uuid4().hex}")


LATE = """WITH e AS (SELECT event_id, ts, CASE WHEN event_id % 7 = 0 THEN 3 ELSE least(day(ts) // 10, 2) END AS batch FROM events),
marks AS (SELECT batch, max(m) OVER (ORDER BY batch ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) - INTERVAL 2 HOUR AS mark FROM (SELECT batch, max(ts) AS m FROM e GROUP BY 1))
SELECT event_id, coalesce(ts < mark, false) AS late FROM e JOIN marks USING (batch)"""


@query("stream_late_parts", LATE)
def _(spark, sf):
    """Parts by micro-batch of ten days; every seventh comes after all others, most of these late by more than two hours."""
    source, stage, late, checkpoint = (scratch(spark) for _ in range(4))
    batch = F.when(F.col("event_id") % 7 == 0, 3).otherwise(F.least(F.expr("dayofmonth(ts) div 10"), F.lit(2))).cast("int")
    rows = X.table(spark, sf, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), batch.alias("batch"))
    for k in range(4):
        rows.where(F.col("batch") == k).drop("batch").coalesce(1).write.mode("append").parquet(source)
        time.sleep(0.05)  # files come in the order of their times
    stream = spark.readStream.schema(rows.drop("batch").schema).option("maxFilesPerTrigger", 1).parquet(source)
    A.stage_recipes(stream, stage, checkpoint, "ts", 7200, late).awaitTermination()
    out = A.staged(spark, stage).select("event_id", F.lit(False).alias("late"))
    return out.union(A.staged(spark, late).select("event_id", F.lit(True)))


@query("stream_static_join", with_ctes("raw", "SELECT storage_type, CAST(sum(n_bytes * byte_day) AS BIGINT) AS units_day FROM raw, (VALUES ('hot', 21000), ('cold', 4000)) p(storage_type, byte_day) GROUP BY 1"))
def _(spark, sf):
    source = scratch(spark)
    rows = X.doc_recipes(spark, sf).select("file_id", "block_no", "n_bytes")
    rows.write.parquet(source)
    priced = spark.readStream.schema(rows.schema).parquet(source).crossJoin(F.broadcast(price_book(spark, ["A"], ("hot", "cold"))))
    sums = priced.groupBy("storage_type").agg(F.sum(F.col("n_bytes") * F.col("byte_day")).alias("units_day"))
    return A.run_to_memory(sums, f"priced_{uuid.uuid4().hex}", "complete")
