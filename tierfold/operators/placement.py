"""Which storage type a block goes to, by expected cost; hints, their correction by references, promotion."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tierfold.pricing import Price

# Reads a day of the restore classes.
CLASS_RATES = {"frequent": 1 / 30, "sporadic": 1 / 365, "rare": 0.001 / 365}


def insert_share(price: Price, n_bytes: Column, capacity: int) -> Column:
    """A block's share of its container's PUT, in units."""
    return F.round(n_bytes * price.put / capacity).cast("bigint")


def restore_price(price: Price, n_bytes: Column, requests: Column | float = 1.0) -> Column:
    """Units to read a block once; requests is 1 (the upper bound) or a file's requests per block."""
    r = F.lit(requests) if isinstance(requests, float) else requests
    return price.get * r + n_bytes * (price.retrieval + price.egress)


def run_cost(price: Price, n_bytes: Column, days: Column, reads_day: Column, requests: Column | float = 1.0, respect_minimum: bool = False) -> Column:
    """Units to keep a block for so many days and read it so often; with respect_minimum the type's minimum is billed."""
    billed = F.greatest(days, F.lit(price.min_days)) if respect_minimum else days
    return F.round(n_bytes * billed * price.byte_day + days * reads_day * restore_price(price, n_bytes, requests)).cast("bigint")


def placement_costs(blocks: DataFrame, prices: dict[str, Price], capacity: int, respect_minimum: bool = False, requests: Column | float = 1.0) -> DataFrame:
    """blocks (n_bytes, days, reads_day) with a column <type>_units for each type: what it costs there from now to its expiry."""
    n, d, q = F.col("n_bytes"), F.col("days"), F.col("reads_day")
    return blocks.withColumns({f"{t}_units": insert_share(p, n, capacity) + run_cost(p, n, d, q, requests, respect_minimum) for t, p in prices.items()})


def choose_storage(costs: DataFrame, types: list[str], max_retrieval: Column | None = None, retrieval_hours: dict[str, int] | None = None) -> DataFrame:
    """costs with storage_type: the cheapest, by name among equals; types slower than max_retrieval hours are left out.

    The first type is taken where all are too slow.
    """
    options = []
    for t in types:
        item = F.struct(F.col(f"{t}_units").alias("units"), F.lit(t).alias("t"))
        slow = None if max_retrieval is None else F.coalesce(F.lit((retrieval_hours or {}).get(t, 0)) > max_retrieval, F.lit(False))
        options.append(item if slow is None else F.when(~slow, item))
    best = options[0]["t"] if len(options) == 1 else F.least(*options)["t"]
    return costs.withColumn("storage_type", F.coalesce(best, F.lit(types[0])))


def inherit_hints(recipe: DataFrame, rate: str = "sum") -> DataFrame:
    """(fp, refs, expires_on, reads_pico) of blocks from the hints of the files that refer to them."""
    from tierfold.operators.dedup import collapse

    return collapse(recipe, rate=rate).select("fp", "n_bytes", "refs", "expires_on", "reads_pico")


def adjust_hints(blocks: DataFrame, expected: int | Column, which: str = "both") -> DataFrame:
    """days and reads_day scaled by the references a block still expects: R - r while r < R, at least 1. which: days, reads or both."""
    r = F.lit(expected) if isinstance(expected, int) else expected
    factor = F.greatest(r - F.col("refs"), F.lit(1))
    out = blocks.withColumn("factor", factor.cast("bigint"))
    if which in ("days", "both"):
        out = out.withColumn("days", F.col("days") * F.col("factor"))
    if which in ("reads", "both"):
        out = out.withColumn("reads_day", F.col("reads_day") * F.col("factor"))
    return out


def expected_refs_observed(index: DataFrame, mature: Column) -> DataFrame:
    """(expected_refs): the mean references of mature blocks, rounded."""
    return index.where(mature).agg(F.round(F.sum("refs") / F.count(F.lit(1))).cast("bigint").alias("expected_refs"))


def promotions(cold_blocks: DataFrame, hot: Price, cold: Price, capacity: int) -> DataFrame:
    """Cold blocks (n_bytes, days, reads_day after new references) that are cheaper with a hot copy, insert included."""
    n, d, q = F.col("n_bytes"), F.col("days"), F.col("reads_day")
    rated = cold_blocks.withColumn("hot_units", insert_share(hot, n, capacity) + run_cost(hot, n, d, q)).withColumn("cold_units", run_cost(cold, n, d, q))
    return rated.where("hot_units < cold_units")


def rate_from_class(label: Column) -> Column:
    """Reads a day of a restore class, null for none."""
    out = F.lit(None).cast("double")
    for name, rate in CLASS_RATES.items():
        out = F.when(label == name, F.lit(rate)).otherwise(out)
    return out


def rate_from_sla(restores: Column, period_days: Column) -> Column:
    """An upper bound of reads a day from allowed restores in a period."""
    return restores / period_days


def rate_from_history(restores: DataFrame, key: str, days: int, floor: float = 0.0) -> DataFrame:
    """(key, restores, reads_day) from a restore log of so many days."""
    counted = restores.groupBy(key).agg(F.count(F.lit(1)).alias("restores"))
    return counted.withColumn("reads_day", F.round((F.col("restores") + floor) / days, 9))
