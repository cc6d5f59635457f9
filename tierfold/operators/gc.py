"""Garbage collection: marking, container liveness, strategies by cost, relocation."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tierfold.operators.containers import pack_containers
from tierfold.operators.placement import run_cost
from tierfold.pricing import Price

CONTAINER = ["system_id", "shard", "ordinal"]
STRATEGIES = ("empty_only", "payback_30", "payback_next_run", "live_below_25", "live_below_50", "live_below_75", "live_below_99", "expiry_aware")


def expire_files(manifest: DataFrame, as_of: str) -> DataFrame:
    """Files that remain: not removed, and without expiry or with one after as_of."""
    return manifest.where(F.col("expires_on").isNull() | (F.col("expires_on") > F.lit(as_of).cast("date")))


def early_delete(manifest: DataFrame, removed: DataFrame, worm: bool = False) -> DataFrame:
    """The manifest without removed files (file_id). With worm, files that have not expired stay: they are write-once."""
    return manifest if worm else manifest.join(removed.select("file_id"), "file_id", "left_anti")


def worm_violations(manifest: DataFrame, removed: DataFrame, as_of: str) -> DataFrame:
    """Asked-for removals that a write-once policy refuses."""
    return manifest.join(removed.select("file_id"), "file_id", "left_semi").where(F.col("expires_on") > F.lit(as_of).cast("date"))


def mark_live(recipe: DataFrame, live_files: DataFrame) -> DataFrame:
    """(fp, refs, expires_on): blocks that files which remain refer to. live_files: file_id, expires_on; with reads_pico,
    the sum of the files' read rates comes too.

    Two levels, so that repeats in a file count once and hot blocks combine before they are moved.
    """
    rates = [c for c in ("reads_pico",) if c in live_files.columns]
    by_file = recipe.select("file_id", "fp").join(live_files.select("file_id", "expires_on", *rates), "file_id").groupBy("fp", "file_id").agg(F.max("expires_on").alias("expires_on"), *(F.max(c).alias(c) for c in rates))
    return by_file.groupBy("fp").agg(F.count(F.lit(1)).alias("refs"), F.max("expires_on").alias("expires_on"), *(F.sum(c).alias(c) for c in rates))


def container_liveness(placed: DataFrame, live: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """One row a container: live and dead blocks and bytes, the latest expiry of its live blocks, created_on.

    Where placed has the column surplus, rows for which it holds count as dead: copies that nothing needs.
    """
    keys = keys or CONTAINER
    known = live.select("fp", F.col("expires_on").alias("live_until"), F.lit(1).alias("live"))
    rows = placed.join(known, "fp", "left")
    if "surplus" in placed.columns:
        rows = rows.withColumn("live", F.when(~F.col("surplus"), F.col("live"))).withColumn("live_until", F.when(~F.col("surplus"), F.col("live_until")))
    when = lambda c: F.sum(F.when(F.col("live") == 1, F.col(c)).otherwise(0))
    out = [F.sum(F.coalesce("live", F.lit(0))).cast("bigint").alias("live_blocks"), when("n_bytes").alias("live_bytes"), F.sum(F.when(F.col("live").isNull(), F.col("n_bytes")).otherwise(0)).alias("dead_bytes"), F.max("live_until").alias("max_expiry")]
    if "created_on" in placed.columns:
        out.append(F.max("created_on").alias("created_on"))
    return rows.groupBy(*keys).agg(*out)


def price_of(price: Price | dict[str, Price], field: str) -> Column:
    """A field of the price, by the row's storage_type where there are several."""
    if isinstance(price, Price):
        return F.lit(getattr(price, field))
    return F.coalesce(*(F.when(F.col("storage_type") == t, F.lit(getattr(p, field))) for t, p in price.items()))


def early_fee(price: Price | dict[str, Price], as_of: str) -> Column:
    """Units for the days that a container of live_bytes and dead_bytes is short of its type's minimum if it goes at as_of."""
    age = F.date_diff(F.lit(as_of).cast("date"), F.col("created_on"))
    return (F.col("live_bytes") + F.col("dead_bytes")) * F.greatest(price_of(price, "min_days") - age, F.lit(0)) * price_of(price, "byte_day")


def rewrite_cost(price: Price | dict[str, Price], capacity: int, as_of: str | None = None) -> Column:
    """Units to rewrite a container's live part in its own type: one read, retrieval, its share of a new container and, with
    as_of, the fee for early deletion (the row has created_on)."""
    # The product of a large container's bytes and the price of a request is beyond 64 bits.
    share = (F.col("live_bytes").cast("decimal(19,0)") * price_of(price, "put").cast("decimal(19,0)")).cast("double") / capacity
    early = F.lit(0) if as_of is None else early_fee(price, as_of)
    return F.round(price_of(price, "get") + F.col("live_bytes") * price_of(price, "retrieval") + share + early).cast("bigint")


def hold_cost(price: Price | dict[str, Price], days: Column) -> Column:
    """Units to keep a container's dead bytes for so many days."""
    return F.col("dead_bytes") * price_of(price, "byte_day") * days


def horizon(strategy: str, as_of: str, gc_every: int) -> Column | None:
    """Days within which a rewrite must pay, or None where the strategy has no horizon."""
    if strategy == "expiry_aware":
        days = F.greatest(F.date_diff(F.col("max_expiry"), F.lit(as_of).cast("date")), F.lit(0))
        return F.coalesce((F.ceil(days / gc_every) * gc_every).cast("bigint"), F.lit(0).cast("bigint"))
    if strategy == "payback_next_run":
        return F.lit(gc_every).cast("bigint")
    if strategy.startswith("payback_"):
        return F.lit(int(strategy.rpartition("_")[2])).cast("bigint")
    return None


def decide(liveness: DataFrame, strategy: str, price: Price | dict[str, Price], capacity: int, as_of: str, gc_every: int = 30) -> DataFrame:
    """liveness with horizon_days, rewrite_units, hold_units, ratio and action: delete, rewrite or keep.

    A container without live bytes is deleted. Otherwise it is rewritten if its ratio of rewriting to holding is below 1
    (null where there is nothing to hold), or if its live share of the capacity is below the strategy's; never one without
    dead bytes. Rewriting includes the fee for early deletion where liveness has created_on. With several prices by
    storage type, liveness has storage_type.
    """
    days = horizon(strategy, as_of, gc_every)
    told = as_of if "created_on" in liveness.columns else None
    out = liveness.withColumn("horizon_days", F.lit(None).cast("bigint") if days is None else days).withColumn("rewrite_units", rewrite_cost(price, capacity, told))
    hold = F.lit(None).cast("bigint") if days is None else hold_cost(price, F.col("horizon_days"))
    out = out.withColumn("hold_units", hold).withColumn("ratio", F.round(F.try_divide(F.col("rewrite_units").cast("double"), F.col("hold_units").cast("double")), 6))
    if strategy == "empty_only":
        again = F.lit(False)
    elif strategy.startswith("live_below_"):
        again = (F.col("live_bytes") * 100 < int(strategy.rpartition("_")[2]) * F.lit(capacity)) & (F.col("dead_bytes") > 0)
    else:
        again = F.coalesce(F.col("rewrite_units") < F.col("hold_units"), F.lit(False))
    return out.withColumn("action", F.when(F.col("live_bytes") == 0, "delete").when(again, "rewrite").otherwise("keep"))


def days_for_live_fraction(p: float, price: Price, capacity: int) -> float:
    """The horizon at which a full container with live share p breaks even; no early fee."""
    cost = price.get + p * capacity * price.retrieval + p * price.put
    return cost / ((1 - p) * capacity * price.byte_day)


def decide_tiered(blocks: DataFrame, liveness: DataFrame, prices: dict[str, Price], capacity: int, as_of: str, gc_every: int = 30, keys: list[str] | None = None) -> tuple[DataFrame, DataFrame]:
    """(decisions, moves) where containers have a storage_type and blocks may go to another.

    blocks: container's columns, fp, n_bytes, storage_type, days (to expiry), reads_day. liveness has storage_type too. A
    container is rewritten if that (the fee for early deletion included) costs less than holding its dead bytes plus what
    its live blocks save where they then go. moves has each live block's dest; it holds for blocks of rewritten containers.
    """
    keys = keys or CONTAINER
    run = {t: run_cost(p, F.col("n_bytes"), F.col("days"), F.col("reads_day")) for t, p in prices.items()}
    insert = {t: F.round(F.col("n_bytes") * p.put / capacity).cast("bigint") for t, p in prices.items()}
    best = F.least(*(F.struct((insert[t] + run[t]).alias("units"), F.lit(t).alias("t")) for t in prices))["t"]
    of = lambda cost, by: F.coalesce(*(F.when(F.col(by) == t, cost[t]) for t in prices))
    moves = blocks.withColumn("dest", best).withColumn("insert_units", of(insert, "dest")).withColumn("saved_units", of(run, "storage_type") - of(run, "dest"))
    sums = moves.groupBy(*keys).agg(F.sum("insert_units").alias("insert_units"), F.sum("saved_units").alias("saved_units"))
    days = horizon("expiry_aware", as_of, gc_every)
    early = early_fee(prices, as_of) if "created_on" in liveness.columns else F.lit(0)
    fetch = price_of(prices, "get") + F.col("live_bytes") * price_of(prices, "retrieval") + early
    held = hold_cost(prices, F.col("horizon_days"))
    rated = liveness.join(sums, keys, "left").withColumn("horizon_days", days).withColumn("cost_units", fetch + F.coalesce("insert_units", F.lit(0))).withColumn("gain_units", held + F.coalesce("saved_units", F.lit(0)))
    return rated.withColumn("action", F.when(F.col("live_bytes") == 0, "delete").when(F.col("cost_units") < F.col("gain_units"), "rewrite").otherwise("keep")), moves


def drop_extra_copies(copies: DataFrame) -> DataFrame:
    """Copies of a block beside its cheapest: fp, storage_type, units of every copy in, those to drop out."""
    keep = copies.groupBy("fp").agg(F.min(F.struct("units", "storage_type"))["storage_type"].alias("kept"))
    return copies.join(keep, "fp").where("storage_type <> kept").drop("kept")


def relocate(placed: DataFrame, live: DataFrame, decisions: DataFrame, capacity: int, keys: list[str] | None = None) -> DataFrame:
    """Live blocks of containers to rewrite, with new_ordinal and new_offset: packed anew, in the order of their old places."""
    keys = keys or CONTAINER
    moved = placed.join(decisions.where("action = 'rewrite'").select(*keys), keys, "left_semi").join(live.select("fp"), "fp", "left_semi")
    old = moved.withColumnsRenamed({"ordinal": "old_ordinal", "offset": "old_offset"})
    return pack_containers(old, capacity, "system", keys=("system_id",)).withColumnsRenamed({"ordinal": "new_ordinal", "offset": "new_offset"})


def new_addresses(placed: DataFrame, decisions: DataFrame, moves: DataFrame, live: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """The index after a run: (system_id, fp, generation, ordinal, offset, n_bytes). Blocks of deleted containers and dead ones of rewritten containers are gone."""
    keys = keys or CONTAINER
    kept = placed.join(decisions.where("action = 'keep'").select(*keys), keys, "left_semi").select("system_id", "fp", F.lit(0).alias("generation"), "ordinal", "offset", "n_bytes")
    new = moves.select("system_id", "fp", F.lit(1).alias("generation"), F.col("new_ordinal").alias("ordinal"), F.col("new_offset").alias("offset"), "n_bytes")
    return kept.union(new)
