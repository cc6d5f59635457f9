"""Cost and size measures over recipes, liveness and bills."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tierfold.pricing import units_sum


def dedup_ratio(recipe: DataFrame, *keys: str) -> DataFrame:
    """All and different blocks and bytes, and their ratio. Two levels, so that one hot block does not gather in a task."""
    blocks = recipe.groupBy(*keys, "fp").agg(F.count(F.lit(1)).alias("n"), F.max("n_bytes").alias("one"), F.sum("n_bytes").alias("all"))
    sums = blocks.groupBy(*keys).agg(F.sum("n").alias("blocks"), F.count(F.lit(1)).alias("unique_blocks"), F.sum("all").alias("n_bytes"), F.sum("one").alias("unique_bytes"))
    return sums.withColumn("ratio", F.round(F.col("n_bytes") / F.col("unique_bytes"), 6))


def tco(ledger: DataFrame, *keys: str) -> DataFrame:
    """Total units by keys. ledger: keys, component, units."""
    return ledger.groupBy(*keys).agg(units_sum("units").alias("units"))


def tco_breakdown(ledger: DataFrame, *keys: str) -> DataFrame:
    """Sums by all leading parts of keys; null where a key is summed over."""
    return ledger.rollup(*keys).agg(units_sum("units").alias("units"))


def normalise(totals: DataFrame, group: list[str], value: str = "units") -> DataFrame:
    """totals with normalised: over the least of its comparison group."""
    least = F.min(F.col(value).cast("double")).over(Window.partitionBy(*group))
    return totals.withColumn("normalised", F.round(F.col(value).cast("double") / least, 6))


def summarise(normalised: DataFrame, *axis: str) -> DataFrame:
    """Least, largest and mean of normalised costs along an axis."""
    total = F.sum(F.round(F.col("normalised") * 1_000_000).cast("bigint"))
    return normalised.groupBy(*axis).agg(F.min("normalised").alias("least"), F.max("normalised").alias("most"), F.round(total / F.count(F.lit(1)) / 1_000_000, 6).alias("mean"))


def saving(totals: DataFrame, group: list[str], mode_col: str, method: str, base: str, value: str = "units") -> DataFrame:
    """(group, saving): 1 - method / base, of totals that have both."""
    of = lambda m: F.max(F.when(F.col(mode_col) == m, F.col(value).cast("double")))
    return totals.groupBy(*group).agg(F.round(1 - of(method) / of(base), 6).alias("saving"))


def container_fates(decisions: DataFrame, *keys: str) -> DataFrame:
    """Containers kept, rewritten and deleted."""
    n = lambda a: F.sum(F.when(F.col("action") == a, 1).otherwise(0)).cast("bigint")
    return decisions.groupBy(*keys).agg(n("keep").alias("kept"), n("rewrite").alias("rewritten"), n("delete").alias("deleted"))


def space_amplification(liveness: DataFrame) -> DataFrame:
    """Stored over live bytes."""
    sums = liveness.agg(F.sum(F.col("live_bytes") + F.col("dead_bytes")).alias("stored_bytes"), F.sum("live_bytes").alias("live_bytes"))
    return sums.withColumn("amplification", F.round(F.try_divide(F.col("stored_bytes"), F.col("live_bytes")), 6))


def upload_days(n_bytes: Column, link_bps: int) -> Column:
    return F.round(n_bytes * 8 / link_bps / 86400, 6)
