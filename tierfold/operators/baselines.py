"""What the methods are compared with: no dedup, an always-on index, single storage types, coarser tiering."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tierfold.operators.placement import run_cost
from tierfold.pricing import Price


def monthly_bill(n_bytes: Column, prices: DataFrame, df: DataFrame, *keys: str) -> DataFrame:
    """(keys, provider, storage_type, n_bytes, units) to keep bytes for a month of 30 days; prices: a dozen rows."""
    sums = df.groupBy(*keys).agg(F.sum(n_bytes).alias("n_bytes"))
    return sums.crossJoin(F.broadcast(prices)).select(*keys, "provider", "storage_type", "n_bytes", (F.col("n_bytes").cast("decimal(38,0)") * 30 * F.col("byte_day")).cast("decimal(38,0)").alias("units"))


def online_index_cost(stored: DataFrame, block_bytes: int, ratio: int, fp_bytes: int, backups_month: int, volumes_usd: float, servers_usd: float) -> DataFrame:
    """Closed form for each row of stored (n_bytes): fingerprints and their bytes, lookups a month, reads a second, and the monthly
    price of volumes and servers, which are given for a petabyte."""
    sizes = stored.select("n_bytes", (F.expr(f"cast(n_bytes AS decimal(38,0)) div {block_bytes}")).alias("blocks"))
    lookups = f"blocks * {backups_month}L"
    usd = F.round(F.col("n_bytes").cast("double") * float(volumes_usd + servers_usd) / 1e15, 6)
    counts = {"fingerprints": f"blocks div {ratio}", "index_bytes": f"blocks * {fp_bytes}L div {ratio}", "lookups": lookups, "reads_per_second": f"{lookups} div {30 * 86400}"}
    return sizes.select(*(F.expr(v).alias(k) for k, v in counts.items()), usd.alias("usd"))


def lookup_each(recipe: DataFrame, index: DataFrame, max_index_rows: int = 5_000_000) -> DataFrame:
    """The online way for counting: every entry is looked up in an index that all workers hold. (lookups, hits).

    The index must fit a worker; beyond max_index_rows this raises instead of broadcasting.
    """
    n = index.count()
    if n > max_index_rows:
        raise ValueError(f"{n} index rows are more than a worker may hold ({max_index_rows})")
    shared = recipe.sparkSession.sparkContext.broadcast({bytes(r["fp"]) for r in index.select("fp").toLocalIterator()})

    def probe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = shared.value
        for b in batches:
            hits = sum(fp.as_py() in known for fp in b.column(0))
            yield pa.RecordBatch.from_arrays([pa.array([b.num_rows]), pa.array([hits])], ["lookups", "hits"])

    return recipe.select("fp").mapInArrow(probe, "lookups bigint, hits bigint").agg(F.sum("lookups").alias("lookups"), F.sum("hits").alias("hits"))


def sorted_index_join(recipe: DataFrame, index: DataFrame, n: int) -> DataFrame:
    """New blocks by sorting both sides by range instead of bucketing them by hash."""
    a = recipe.select("fp").distinct().repartitionByRange(n, "fp").sortWithinPartitions("fp")
    return a.join(index.select("fp").repartitionByRange(n, "fp").sortWithinPartitions("fp").hint("merge"), "fp", "left_anti")


def single_type(blocks: DataFrame, storage_type: str) -> DataFrame:
    return blocks.withColumn("storage_type", F.lit(storage_type))


def age_policy(blocks: DataFrame, age_days: Column, cold_after: int) -> DataFrame:
    """By age alone: hot until a file is so old."""
    return blocks.withColumn("storage_type", F.when(age_days >= cold_after, "cold").otherwise("hot"))


def best_per_file(blocks: DataFrame, prices: dict[str, Price], capacity: int) -> DataFrame:
    """Blocks with the type that is cheapest for their whole owner file. blocks: file_id, n_bytes, days, reads_day."""
    cost = {t: F.round(F.col("n_bytes") * p.put / capacity).cast("bigint") + run_cost(p, F.col("n_bytes"), F.col("days"), F.col("reads_day")) for t, p in prices.items()}
    files = blocks.groupBy("file_id").agg(*(F.sum(c).alias(f"{t}_file") for t, c in cost.items()))
    best = F.least(*(F.struct(F.col(f"{t}_file").alias("units"), F.lit(t).alias("t")) for t in prices))["t"]
    return blocks.join(files.select("file_id", best.alias("storage_type")), "file_id")


def compute_cost(hours: Column, rate: Column, spot_discount: Column | float = 0.0, interrupted_first_hour: Column | None = None) -> Column:
    """Dollars for server hours; interruptible servers are cheaper, and cost nothing if interrupted in their first hour."""
    d = F.lit(spot_discount) if isinstance(spot_discount, float) else spot_discount
    usd = F.round(hours * rate * (1 - d), 6)
    return usd if interrupted_first_hour is None else F.when(interrupted_first_hour, F.lit(0.0)).otherwise(usd)
