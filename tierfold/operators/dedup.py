"""The dedup run's operators: admission, new blocks against the bucketed index, owners, addresses, index merge."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tierfold.functions.chunking import bucket_of, fingerprint

#: Bits of block_no beside reg_seq in a packed owner.
OWNER_BITS = 31


def build_raw_recipes(blocks: DataFrame, algo: str = "sha256") -> DataFrame:
    """Blocks with payloads → recipe rows: the payload gives way to its fingerprint, repeats stay."""
    return blocks.withColumn("fp", fingerprint("payload", algo)).drop("payload")


def admit(manifest: DataFrame, recipe: DataFrame) -> DataFrame:
    """Rows of the files whose recipes have arrived in full. manifest: system_id, file_id, declared_blocks."""
    arrived = recipe.groupBy("system_id", "file_id").agg(F.count_distinct("block_no").alias("arrived"))
    full = manifest.join(arrived, ["system_id", "file_id"]).where("arrived = declared_blocks").select("system_id", "file_id")
    return recipe.join(full, ["system_id", "file_id"], "left_semi")


def scope_keys(scope: str) -> list[str]:
    """What makes two blocks the same: the fingerprint, within one system if systems share nothing."""
    return ["fp"] if scope == "global" else ["system_id", "fp"]


def collapse(recipe: DataFrame, scope: str = "global", rate: str = "sum") -> DataFrame:
    """One row a block: owner (first appearance), n_bytes, entries, refs (files), expires_on (latest), reads_pico.

    Rates are whole pico-reads a day, summed over files (or their largest, rate="max"). Two levels of aggregation, each
    with a map-side part: by file, so that repeats in a file count once, then by block. Missing hints count as none.
    """
    keys = scope_keys(scope)
    for c, kind in (("expires_on", "date"), ("reads_pico", "bigint")):
        if c not in recipe.columns:
            recipe = recipe.withColumn(c, F.lit(None).cast(kind))
    owner = F.struct("reg_seq", "file_id", "block_no", F.col("system_id").alias("owner_system"))
    by_file = recipe.groupBy(*keys, *(["system_id"] if scope == "global" else []), "file_id").agg(F.min(owner).alias("owner"), F.max("n_bytes").alias("n_bytes"), F.count(F.lit(1)).alias("entries"), F.max("expires_on").alias("expires_on"), F.max("reads_pico").alias("reads_pico"))
    return by_file.groupBy(*keys).agg(
        F.min("owner").alias("owner"),
        F.max("n_bytes").alias("n_bytes"),
        F.sum("entries").alias("entries"),
        F.count(F.lit(1)).alias("refs"),
        F.max("expires_on").alias("expires_on"),
        (F.sum if rate == "sum" else F.max)("reads_pico").alias("reads_pico"),
    )


def first_appearance(recipe: DataFrame, scope: str = "global") -> DataFrame:
    """The recipe row that owns each block: the first by registration, file and place."""
    keys = scope_keys(scope)
    rest = [c for c in ("system_id", "n_bytes") if c not in keys]
    owner = recipe.groupBy(*keys).agg(F.min(F.struct("reg_seq", "file_id", "block_no", *rest)).alias("o"))
    return owner.select(*keys, *(F.col("o")[c].alias(c) for c in ["reg_seq", "file_id", "block_no", *rest]))


def first_appearance_packed(recipe: DataFrame, n_buckets: int) -> DataFrame:
    """(fp_bucket, fp, owner, n_bytes, entries) with owner = reg_seq * 2^31 + block_no: fixed width, so that it is aggregated by hash.

    For registration numbers that are unique by file and below 2^32, as the store gives them.
    """
    packed = F.shiftleft(F.col("reg_seq").cast("long"), OWNER_BITS).bitwiseOR(F.col("block_no").cast("long"))
    return recipe.groupBy(bucket_of("fp", n_buckets).alias("fp_bucket"), "fp").agg(F.min(packed).alias("owner"), F.min("n_bytes").alias("n_bytes"), F.count(F.lit(1)).alias("entries"))


def unpack_owner(owner: str = "owner") -> tuple[Column, Column]:
    """(reg_seq, block_no) of a packed owner."""
    return F.shiftright(owner, OWNER_BITS), F.col(owner).bitwiseAND((1 << OWNER_BITS) - 1).cast("int")


def select_new_blocks(blocks: DataFrame, index: DataFrame, scope: str = "global") -> DataFrame:
    """Rows of blocks that the index lacks. Both sides are keyed by fingerprint; an index bucketed by it is not moved."""
    return blocks.join(index.select(*scope_keys(scope)), scope_keys(scope), "left_anti")


def match_index(blocks: DataFrame, index: DataFrame) -> DataFrame:
    """Blocks with known (the index has them) and the index's address columns, in one pass."""
    return blocks.join(index.withColumn("known", F.lit(True)), "fp", "left").withColumn("known", F.coalesce("known", F.lit(False)))


def resolve_recipes(recipe: DataFrame, addresses: DataFrame) -> DataFrame:
    """Recipe rows with the address columns of their blocks. A hot block's rows are split by the adaptive skew join."""
    return recipe.join(addresses, "fp")


def merge_index(index: DataFrame, delta: DataFrame) -> DataFrame:
    """New index: blocks of either side; refs and rates add up, expiry is the latest, addresses of known blocks stay.

    Both sides: fp, refs, expires_on, reads_pico and any address columns. Keyed by fp on both sides.
    """
    address = [c for c in index.columns if c not in ("fp", "refs", "expires_on", "reads_pico")]
    a, b = index.alias("a"), delta.alias("b")
    either = lambda c: F.coalesce(F.col(f"a.{c}"), F.col(f"b.{c}"))
    plus = lambda c: F.coalesce(F.col(f"a.{c}") + F.col(f"b.{c}"), F.col(f"a.{c}"), F.col(f"b.{c}"))
    return a.join(b, F.col("a.fp") == F.col("b.fp"), "full").select(
        either("fp").alias("fp"), plus("refs").alias("refs"), F.greatest("a.expires_on", "b.expires_on").alias("expires_on"), plus("reads_pico").alias("reads_pico"), *(either(c).alias(c) if c in delta.columns else F.col(f"a.{c}") for c in address)
    )


def due_runs(calendar: DataFrame, every_days: int) -> DataFrame:
    """(run_on) of a calendar of (first_day, last_day): every so many days."""
    return calendar.select(F.explode(F.expr(f"sequence(first_day, last_day, interval {every_days} days)")).alias("run_on"))


def select_for_tiering(files: DataFrame, as_of: str, min_age_days: int) -> DataFrame:
    """Files registered at least so many days before as_of and not yet expired then."""
    aged = F.date_diff(F.lit(as_of).cast("date"), F.col("registered_at")) >= min_age_days
    return files.where(aged & (F.col("expires_on").isNull() | (F.col("expires_on") > F.lit(as_of).cast("date"))))


def bucketize(df: DataFrame, n_buckets: int) -> DataFrame:
    """df with fp_bucket, one task a bucket."""
    return df.withColumn("fp_bucket", bucket_of("fp", n_buckets)).repartition(n_buckets, "fp_bucket")


def plan_buckets(n_rows: int, row_bytes: int, memory_bytes: int) -> int:
    """The smallest number of buckets, a power of two, of which each fits the memory of a task."""
    need = max(1, -(-n_rows * row_bytes // memory_bytes))
    return 1 << (need - 1).bit_length()


def locality_hit_rate(resolved: DataFrame) -> DataFrame:
    """(hits, entries): how often an entry's container is that of the entry before it in the file."""
    w = Window.partitionBy("file_id").orderBy("block_no")
    marked = resolved.withColumn("hit", (F.lag("ordinal").over(w) == F.col("ordinal")) & (F.lag("system_id").over(w) == F.col("system_id")))
    return marked.agg(F.sum(F.when(F.col("hit"), 1).otherwise(0)).alias("hits"), F.count(F.lit(1)).alias("entries"))
