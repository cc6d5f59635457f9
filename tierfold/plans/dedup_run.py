"""The whole dedup run: admission, new blocks, containers, resolved recipes, upload plan, new index."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierfold.operators.containers import container_id, pack_containers
from tierfold.operators.dedup import admit, collapse, match_index, resolve_recipes
from tierfold.operators.upload import upload_plan


@dataclass
class DedupPlan:
    """What a run decides, as lazy DataFrames: nothing is read but recipes that arrived and the index."""

    recipe: DataFrame
    blocks: DataFrame
    new: DataFrame
    placed: DataFrame
    addresses: DataFrame
    resolved: DataFrame
    upload: DataFrame

    def summary(self) -> DataFrame:
        """One row a system: entries, unique_blocks, new_blocks, new_bytes (of blocks it owns)."""
        seen = self.recipe.groupBy("system_id", "fp").agg(F.count(F.lit(1)).alias("n")).groupBy("system_id").agg(F.sum("n").alias("entries"), F.count(F.lit(1)).alias("unique_blocks"))
        new = self.new.groupBy("system_id").agg(F.count(F.lit(1)).alias("new_blocks"), F.sum("n_bytes").alias("new_bytes"))
        zero = lambda c: F.coalesce(c, F.lit(0)).alias(c)
        return seen.join(new, "system_id", "left").select("system_id", "entries", "unique_blocks", zero("new_blocks"), zero("new_bytes"))


def plan_dedup(manifest: DataFrame, recipe: DataFrame, index: DataFrame, capacity: int, mode: str = "system", version: str = "v1") -> DedupPlan:
    """Plan a run. index: fp and, if it holds addresses, container_id and offset (those of known blocks are used).

    Container ids come from the version and place, so that a repeated run makes the same ones.
    """
    admitted = admit(manifest, recipe)
    blocks = collapse(admitted)
    if "container_id" not in index.columns:
        index = index.select("fp", F.lit(None).cast("string").alias("container_id"), F.lit(None).cast("bigint").alias("offset"))
    matched = match_index(blocks, index.select("fp", "container_id", "offset"))
    new = matched.where(~F.col("known")).select("fp", F.col("owner.owner_system").alias("system_id"), "owner.reg_seq", "owner.file_id", "owner.block_no", "n_bytes")
    placed = pack_containers(new, capacity, mode).withColumn("container_id", container_id(F.lit(version), "system_id", "shard", F.col("ordinal").cast("string")))
    old = matched.where("known").select("fp", "container_id", "offset")
    addresses = placed.select("fp", "container_id", "offset").union(old)
    resolved = resolve_recipes(admitted.select("file_id", "block_no", "fp", "n_bytes"), addresses)
    return DedupPlan(admitted, blocks, new, placed, addresses, resolved, upload_plan(placed))
