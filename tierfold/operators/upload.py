"""What each system has to upload, and what of it has arrived."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

CONTAINER = ["system_id", "shard", "ordinal"]


def upload_plan(placed: DataFrame) -> DataFrame:
    """One row a block to upload: where it goes (container, slot, offset) and where the system finds it (file, block_no)."""
    slot = F.row_number().over(Window.partitionBy(*CONTAINER).orderBy("offset", "reg_seq", "block_no")) - 1
    return placed.select(*CONTAINER, slot.alias("slot"), "offset", "fp", "n_bytes", F.col("file_id").alias("src_file_id"), F.col("block_no").alias("src_block_no"))


def nested_plan(plan: DataFrame) -> DataFrame:
    """One row a container with its blocks in order: what a system fetches. A container bounds the array."""
    return plan.groupBy(*CONTAINER).agg(F.array_sort(F.collect_list(F.struct("slot", "offset", "n_bytes", "src_file_id", "src_block_no"))).alias("blocks"))


def missing_uploads(plan: DataFrame, acks: DataFrame) -> DataFrame:
    """Planned containers without an acknowledgement. acks: the container's columns."""
    return plan.select(*CONTAINER).distinct().join(acks, CONTAINER, "left_anti")


def commit_uploads(manifest: DataFrame, resolved: DataFrame, missing: DataFrame) -> DataFrame:
    """(system_id, file_id, state): ready if no container that the file's recipe needs is missing, else planned.

    resolved: file_id and the container's columns of each entry's block; blocks of older runs count as uploaded.
    """
    late = resolved.join(missing, CONTAINER, "left_semi").select("file_id").distinct().withColumn("late", F.lit(True))
    return manifest.join(late, "file_id", "left").select("system_id", "file_id", F.when(F.col("late"), "planned").otherwise("ready").alias("state"))
