"""The streaming front door equals the batch, and loses nothing."""

import uuid

import pytest
from pyspark.sql import functions as F

from tierfold.queries import QUERIES
from tierfold.streaming import arrivals as A


def test_staging_is_repeatable(spark, tmp_path):
    rows = spark.createDataFrame([(f"f{i % 5}", i) for i in range(50)], "file_id string, block_no int")
    rows.write.parquet(str(tmp_path / "in"))
    stream = lambda: spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in"))
    for _ in range(2):
        A.stage_recipes(stream(), str(tmp_path / "stage"), str(tmp_path / "check")).awaitTermination()
    assert sorted(map(tuple, A.staged(spark, str(tmp_path / "stage")).collect())) == sorted(map(tuple, rows.collect()))


def test_inline_equals_batch(spark, tmp_path):
    rows = spark.createDataFrame([(str(i % 7), i) for i in range(60)], "fp string, n int").withColumn("ts", F.expr("timestamp'2024-01-01' + make_interval(0, 0, 0, 0, 0, n)"))
    rows.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in"))
    assert sorted(r.fp for r in A.run_to_memory(A.inline_dedup(stream), f"m{uuid.uuid4().hex}").collect()) == [str(i) for i in range(7)]
    assert sorted(r.fp for r in A.run_to_memory(A.inline_dedup_bounded(stream, "ts", "1 day"), f"m{uuid.uuid4().hex}").collect()) == [str(i) for i in range(7)]


def test_late_parts_are_kept(spark):
    rows = spark.createDataFrame([(1, "2024-01-01"), (2, "2024-01-09")], "n int, ts string").withColumn("ts", F.col("ts").cast("timestamp"))
    on_time, late = A.split_late(rows, "ts", F.lit("2024-01-05").cast("timestamp"))
    assert [r.n for r in on_time.collect()] == [2] and [r.n for r in late.collect()] == [1]


def test_complete_files(spark, tmp_path):
    rows = spark.createDataFrame([("a", 2), ("b", 3), ("a", 2), ("c", 1), ("b", 3)], "file_id string, declared bigint")
    rows.write.parquet(str(tmp_path / "in"))
    out = A.complete_files(spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in")), give_up=False)
    got = {r.file_id: (r.parts, r.complete) for r in A.run_to_memory(out, f"m{uuid.uuid4().hex}", "update").collect()}
    assert got == {"a": (2, True), "c": (1, True)}


def test_session_windows(spark):
    rows = spark.createDataFrame([("u", "2024-01-01 00:00:00"), ("u", "2024-01-01 01:00:00"), ("u", "2024-01-02 00:00:00")], "user_id string, ts string").withColumn("ts", F.col("ts").cast("timestamp"))
    assert sorted(r.restores for r in A.restore_sessions(rows, "ts", "user_id", "6 hours").collect()) == [1, 2]


def test_incomplete_files_are_given_up(spark, tmp_path):
    """The timer fires: a file that lacks a part is reported as given up, and its state is gone."""
    import time

    rows = spark.createDataFrame([("a", 2), ("b", 3), ("a", 2)], "file_id string, declared bigint")
    rows.write.parquet(str(tmp_path / "in"))
    out = A.complete_files(spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in")), True, 300)
    name = f"m{uuid.uuid4().hex}"
    q = out.writeStream.format("memory").queryName(name).outputMode("update").trigger(processingTime="1 second").start()
    try:
        until = time.time() + 120
        while time.time() < until and not spark.table(name).where("NOT complete").count():
            time.sleep(1)
    finally:
        q.stop()
    assert {(r.file_id, r.parts, r.complete) for r in spark.table(name).collect()} == {("a", 2, True), ("b", 1, False)}


@pytest.mark.parametrize("name", ["stream_inline_dedup", "inline_dedup_equals_batch"])
def test_inline_dedup_does_not_pass_the_driver(spark, sf, name):
    """What the stream found is read from files that its tasks wrote; the memory sink's rows would be in no file."""
    conf = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(conf)
    df = QUERIES[name](spark, sf)
    folders = {f.rsplit("/", 2)[-2] for f in df.inputFiles()}
    assert len(folders) == (1 if name == "stream_inline_dedup" else 2) and spark.conf.get(conf) == before
