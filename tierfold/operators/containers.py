"""Packing blocks into containers of a fixed capacity."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tierfold.operators.prefix import sums_before


def shard_of(mode: str, n_shards: int) -> Column:
    """file: a file's containers hold only its blocks; shard: files share; system: all files of a system share."""
    if mode == "file":
        return F.col("file_id").cast("string")
    if mode == "shard":
        return (F.conv(F.substring(F.sha2(F.col("file_id").cast("string"), 256), 1, 8), 16, 10).cast("long") % n_shards).cast("string")
    return F.lit("all")


def container_id(version: Column | str, *parts: str) -> Column:
    """The same for the same run and place, however often a task is repeated."""
    return F.sha2(F.concat_ws("|", version, *parts), 256)


def pack_containers(owners: DataFrame, capacity: int, mode: str = "system", n_shards: int = 16, keys: tuple[str, ...] = ("system_id",)) -> DataFrame:
    """Owners with shard, ordinal and offset: in order of file and place, a container for each `capacity` bytes of the sum before.

    owners: keys, reg_seq, file_id, block_no, n_bytes. A container overshoots its capacity by less than a block. The sum
    has levels, blocks of a file, files of a registration number, and runs of these: no task holds all files of a shard,
    nor all blocks of a long file.
    """
    group = [*keys, "shard"]
    file = [*group, "reg_seq", "file_id"]
    rows = owners.withColumn("shard", shard_of(mode, n_shards))
    files = rows.groupBy(*file).agg(F.sum("n_bytes").alias("file_bytes"))
    seqs = files.groupBy(*group, "reg_seq").agg(F.sum("file_bytes").alias("seq_bytes"))
    starts = sums_before(seqs, group, "reg_seq", "seq_bytes", "seq_start").drop("seq_bytes")
    before = Window.partitionBy(*group, "reg_seq").orderBy("file_id").rowsBetween(Window.unboundedPreceding, -1)
    same = files.withColumn("same_start", F.coalesce(F.sum("file_bytes").over(before), F.lit(0))).join(starts, [*group, "reg_seq"])
    inside = sums_before(rows, file, "block_no", "n_bytes", "inside", 65536, 1)
    placed = inside.join(same.select(*file, (F.col("seq_start") + F.col("same_start")).alias("file_start")), file).withColumn("start", F.col("file_start") + F.col("inside"))
    placed = placed.withColumn("ordinal", F.expr(f"start div {capacity}"))
    first = Window.partitionBy(*group, "ordinal")
    return placed.withColumn("offset", F.col("start") - F.min("start").over(first)).select(*rows.columns, "ordinal", "offset")


def next_fit(sizes: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """(container, offset) of sizes in order: one search in their sums for each container."""
    ends = np.cumsum(sizes, dtype=np.int64)
    ordinals, offsets = np.empty(len(sizes), np.int64), np.empty(len(sizes), np.int64)
    at = k = 0
    while at < len(sizes):
        start = ends[at] - sizes[at]
        stop = max(at + 1, int(np.searchsorted(ends, start + capacity, "right")))
        ordinals[at:stop], offsets[at:stop] = k, ends[at:stop] - sizes[at:stop] - start
        at, k = stop, k + 1
    return ordinals, offsets


def pack_next_fit(owners: DataFrame, capacity: int, mode: str = "shard", n_shards: int = 16, keys: tuple[str, ...] = ("system_id",)) -> DataFrame:
    """As pack_containers, but a container is closed when the next block does not fit: sequential within a shard, so shards must fit a task."""
    rows = owners.withColumn("shard", shard_of(mode, n_shards))
    schema = T.StructType([*rows.schema.fields, T.StructField("ordinal", T.LongType()), T.StructField("offset", T.LongType())])

    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["reg_seq", "file_id", "block_no"], kind="stable")
        ordinals, offsets = next_fit(pdf["n_bytes"].to_numpy(np.int64), capacity)
        return pdf.assign(ordinal=ordinals, offset=offsets)

    return rows.groupBy(*keys, "shard").applyInPandas(pack, schema)


def container_stats(placed: DataFrame, keys: tuple[str, ...] = ("system_id", "shard", "ordinal")) -> DataFrame:
    """One row a container: blocks, bytes, first and last owner file."""
    ends = F.struct("reg_seq", "file_id")
    return placed.groupBy(*keys).agg(F.count(F.lit(1)).alias("n_blocks"), F.sum("n_bytes").alias("used_bytes"), F.min(ends)["file_id"].alias("first_file"), F.max(ends)["file_id"].alias("last_file"))


def file_stats(recipe: DataFrame) -> DataFrame:
    """One row a file: entries, distinct blocks, bytes."""
    return recipe.groupBy("system_id", "file_id").agg(F.count(F.lit(1)).alias("entries"), F.count_distinct("fp").alias("unique_blocks"), F.sum("n_bytes").alias("n_bytes"))


def next_fit_count(capacity: int):
    """A grouped aggregate for containers that next-fit opens over sizes in the order they come."""

    @F.pandas_udf("bigint")
    def count(sizes: pd.Series) -> int:
        return int(next_fit(sizes.to_numpy(np.int64), capacity)[0][-1]) + 1 if len(sizes) else 0

    return count
