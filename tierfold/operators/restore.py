"""Restores: from the cloud alone, of a range, or with the help of what is local; requests and their price."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

ADDRESS = ["system_id", "shard", "ordinal"]


def restore_plan(resolved: DataFrame, files: list[str] | None = None) -> DataFrame:
    """Entries of the files in order, with where each byte run goes: file_id, block_no, address, offset, n_bytes, file_offset."""
    rows = resolved if files is None else resolved.where(F.col("file_id").isin(files))
    before = Window.partitionBy("file_id").orderBy("block_no").rowsBetween(Window.unboundedPreceding, -1)
    return rows.withColumn("file_offset", F.coalesce(F.sum("n_bytes").over(before), F.lit(0)))


def restore_range(plan: DataFrame, first: int | Column, last: int | Column) -> DataFrame:
    """Entries that hold bytes first to last, exclusive, of their file."""
    return plan.where((F.col("file_offset") < last) & (F.col("file_offset") + F.col("n_bytes") > first))


def restore_assisted(plan: DataFrame, local: DataFrame) -> DataFrame:
    """Entries to download: those whose blocks the system does not hold. plan has fp; local: fp."""
    return plan.join(local.select("fp"), "fp", "left_anti")


def cache_downloads(local: DataFrame, downloads: DataFrame) -> DataFrame:
    """What is local after a restore that keeps what it fetched."""
    return local.select("fp").union(downloads.select("fp")).distinct()


def with_requests(plan: DataFrame) -> DataFrame:
    """plan with new_request: 1 where an entry does not go on where the entry before it ended, in the same container."""
    w = Window.partitionBy("file_id").orderBy("block_no")
    goes_on = F.lit(True)
    for c in ADDRESS:
        goes_on = goes_on & F.lag(c).over(w).eqNullSafe(F.col(c))
    goes_on = goes_on & (F.lag("offset").over(w) + F.lag("n_bytes").over(w)).eqNullSafe(F.col("offset"))
    return plan.withColumn("new_request", F.when(goes_on, 0).otherwise(1))


def coalesce_requests(plan: DataFrame) -> DataFrame:
    """One row a file: requests after coalescing, blocks (the upper bound of requests), containers, bytes."""
    container = F.struct(*ADDRESS)
    return with_requests(plan).groupBy("file_id").agg(F.sum("new_request").alias("requests"), F.count(F.lit(1)).alias("blocks"), F.count_distinct(container).alias("containers"), F.sum("n_bytes").alias("n_bytes"))


def fragmentation(requests: DataFrame) -> DataFrame:
    """Requests per thousand blocks of each file."""
    return requests.withColumn("per_1000", F.expr("requests * 1000 div blocks"))


def restore_cost(requests: DataFrame, prices: DataFrame) -> DataFrame:
    """Units by file, storage type and component. prices: a price book, a dozen rows."""
    priced = requests.crossJoin(F.broadcast(prices))
    parts = F.expr("stack(3, 'get', requests * get, 'retrieval', n_bytes * retrieval, 'egress', n_bytes * egress) as (component, units)")
    return priced.select("file_id", "provider", "storage_type", parts)


def estimate_error(requests: DataFrame, per_file_estimate: Column) -> DataFrame:
    """|estimate - requests| / requests for an estimate of a file's requests."""
    return requests.withColumn("estimate", per_file_estimate).withColumn("error", F.round(F.abs(F.col("estimate") - F.col("requests")) / F.col("requests"), 6))
