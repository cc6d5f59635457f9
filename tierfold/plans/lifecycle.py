"""Runs against a versioned store: dedup, garbage collection, restore; with one storage type or several.

Datasets of a version:
  addresses  where each copy of a block is (fp, container, offset, n_bytes, storage_type, created_on), bucketed by fp
  hints      what is known of each block's future (fp, refs, expires_on, reads_pico): rows of a block add up, bucketed by fp
  resolved   recipes with addresses (file_id, block_no, fp, ...)
  files      files that can be restored (system_id, file_id, expires_on, reads_pico)
  deleted    containers that the last gc run gave up
and, of a version alone, upload (a dedup run's plan), decisions and moves (a gc run's). A dedup run only appends to the
first four; a gc run writes them anew. File ids are unique across systems.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tierfold.operators import gc
from tierfold.operators.containers import container_id, pack_containers
from tierfold.operators.dedup import admit, collapse
from tierfold.operators.placement import adjust_hints, choose_storage, placement_costs, promotions, run_cost
from tierfold.operators.restore import restore_plan
from tierfold.operators.upload import CONTAINER, missing_uploads
from tierfold.pricing import BOOKS, Price
from tierfold.sources.blocks import delete_containers, read_blocks, write_containers, write_rows
from tierfold.sources.store import MetaStore

ADDRESS = ["system_id", "shard", "ordinal", "container_id", "offset", "n_bytes", "storage_type", "created_on"]
HINTS = ["fp", "refs", "expires_on", "reads_pico"]
SCHEMAS = {
    "addresses": "fp binary, system_id string, shard string, ordinal bigint, container_id string, offset bigint, n_bytes bigint, storage_type string, created_on date",
    "hints": "fp binary, refs bigint, expires_on date, reads_pico bigint",
    "resolved": "file_id string, block_no int, fp binary, " + "system_id string, shard string, ordinal bigint, container_id string, offset bigint, n_bytes bigint, storage_type string, created_on date",
    "files": "system_id string, file_id string, expires_on date, reads_pico bigint",
}
#: Days that a block without an expiry is taken to stay.
ENDLESS = 365
COLD_ONLY = {"cold": BOOKS["A"]["cold"]}


@dataclass
class Report:
    """What a run did; version 0 means that nothing was published."""

    version: int
    counts: dict[str, int]


def dataset(store: MetaStore, name: str, version: int | None = None) -> DataFrame:
    """A dataset, empty where the version has none."""
    return store.read(name, version) if store.has(name, version) else store.spark.createDataFrame([], SCHEMAS[name])


def of_blocks(store: MetaStore, name: str, blocks: DataFrame) -> DataFrame:
    """Rows of the valid version's dataset for these blocks, part by part, so that each stays in its buckets."""
    parts = [p.join(blocks.select("fp"), "fp", "left_semi") for p in store.read_parts(name, store.current())]
    return reduce(DataFrame.unionByName, parts) if parts else dataset(store, name, 0)


def folded(hints: DataFrame) -> DataFrame:
    """One row a block: references and read rates add up, the latest expiry holds."""
    return hints.groupBy("fp").agg(F.sum("refs").alias("refs"), F.max("expires_on").alias("expires_on"), F.sum("reads_pico").alias("reads_pico"))


def index_of(store: MetaStore, version: int | None = None) -> DataFrame:
    """The whole index: a row for each copy, with the block's hints."""
    hints = folded(dataset(store, "hints", version))
    return dataset(store, "addresses", version).join(hints, "fp", "left").withColumn("refs", F.coalesce("refs", F.lit(0).cast("bigint")))


def expected(hints: DataFrame, today: str) -> DataFrame:
    """hints with days (to expiry) and reads_day, as placement takes them."""
    days = F.greatest(F.coalesce(F.date_diff("expires_on", F.lit(today).cast("date")), F.lit(ENDLESS)), F.lit(0)).cast("bigint")
    return hints.withColumn("days", days).withColumn("reads_day", F.coalesce("reads_pico", F.lit(0)).cast("double") / F.lit(1e12))


def readiest(prices: dict[str, Price]) -> Column:
    """Rank of a copy's type by what it costs to read."""
    order = sorted(prices, key=lambda t: (prices[t].retrieval, prices[t].get))
    return F.coalesce(F.array_position(F.array(*map(F.lit, order)), F.col("storage_type")), F.lit(99))


def dedup_run(
    store: MetaStore,
    manifest: DataFrame,
    recipe: DataFrame,
    today: str,
    capacity: int,
    acks: DataFrame | Callable[[DataFrame], DataFrame] | None = None,
    prices: dict[str, Price] | None = None,
    expected_refs: int = 5,
    payloads: DataFrame | None = None,
    objects: str | None = None,
    buckets: int = 16,
) -> Report:
    """One dedup run: admit, find new blocks, place, pack, wait for uploads, publish.

    Files that a version already has are left out, so that a repeated or interrupted run changes nothing twice; a run
    without new files publishes nothing. With several prices each new block goes to the type that is cheapest for what its
    files and expected_refs say, and a block that so far is only in dearer-to-read types gets a second copy where that pays;
    its older recipes stay as they are until gc. acks are the containers that arrived (or a function of the upload plan;
    None: all). Files whose containers are not all there wait for a later run, but all blocks of containers that arrived are in the
    index, so that they are found then, or collected. With payloads (fp, payload) and objects (a folder) containers are written too.

    Of what older runs wrote, only addresses, hints of blocks that occur again, and files are read.
    """
    prices = prices or COLD_ONLY
    store.lock("dedup")
    try:
        version = store.begin()
        known_files = dataset(store, "files", store.current()).select("system_id", "file_id")
        manifest = manifest.join(known_files, ["system_id", "file_id"], "left_anti").dropDuplicates(["system_id", "file_id"])
        fresh_rows = recipe.join(manifest.select("system_id", "file_id"), ["system_id", "file_id"], "left_semi")
        store.write(version, "admitted", admit(manifest, fresh_rows).groupBy("system_id", "file_id").agg(F.count(F.lit(1)).alias("entries")), own=True)
        admitted = store.read("admitted", version)
        if admitted.isEmpty():
            return Report(0, {"new_blocks": 0, "ready_files": 0, "missing_containers": 0, "promoted": 0})
        rows = fresh_rows.join(admitted.select("system_id", "file_id"), ["system_id", "file_id"], "left_semi")
        blocks = collapse(rows)
        store.write(version, "blocks", blocks.select(*HINTS, "n_bytes", F.col("owner.owner_system").alias("system_id"), "owner.reg_seq", "owner.file_id", "owner.block_no"), "fp", buckets, own=True)
        blocks = store.read("blocks", version)
        store.renew()
        # The one pass over the addresses, which do not move: both sides have the same buckets.
        store.write(version, "known", of_blocks(store, "addresses", blocks), "fp", buckets, own=True)
        known = store.read("known", version)
        new = blocks.join(known.select("fp"), "fp", "left_anti").withColumn("promoted", F.lit(False))
        if len(prices) > 1:
            rated = placement_costs(adjust_hints(expected(new, today), expected_refs), prices, capacity)
            to_place = choose_storage(rated, sorted(prices)).select(*new.columns, "storage_type").union(_promoted(store, blocks, known, prices, capacity, today, expected_refs))
        else:
            to_place = new.withColumn("storage_type", F.lit(next(iter(prices))))
        packed = pack_containers(to_place, capacity, "system", keys=("system_id", "storage_type")).withColumn("shard", F.concat(F.lit(f"v{version}-"), "storage_type"))
        named = packed.withColumn("container_id", container_id(F.lit(f"v{version}"), "system_id", "shard", F.col("ordinal").cast("string")))
        store.write(version, "upload", named.select("fp", *CONTAINER, "container_id", "offset", "n_bytes", "storage_type", "promoted", F.col("file_id").alias("src_file_id"), F.col("block_no").alias("src_block_no"), F.lit(today).cast("date").alias("created_on")), own=True)
        uploads = store.read("upload", version)
        if payloads is not None:
            write_containers(uploads, payloads, objects)
        store.renew()
        came = uploads.select(*CONTAINER).distinct() if acks is None else acks(uploads) if callable(acks) else acks
        missing = missing_uploads(uploads, came)
        n_missing = 0 if acks is None else missing.count()
        arrived = uploads.join(missing, CONTAINER, "left_anti") if n_missing else uploads
        store.append(version, "addresses", arrived.select("fp", *ADDRESS), "fp", buckets)
        copies = known.select("fp", *ADDRESS).union(arrived.select("fp", *ADDRESS))
        best = copies.groupBy("fp").agg(F.min(F.struct(readiest(prices).alias("rank"), "container_id", *(c for c in ADDRESS if c != "container_id"))).alias("a")).select("fp", *(F.col(f"a.{c}").alias(c) for c in ADDRESS))
        ready = admitted.select("system_id", "file_id")
        if n_missing:
            late = rows.join(best.select("fp"), "fp", "left_anti").select("system_id", "file_id").distinct()
            ready = ready.join(late, ["system_id", "file_id"], "left_anti")
            rows = rows.join(ready, ["system_id", "file_id"], "left_semi")
            blocks = collapse(rows)
        store.append(version, "hints", blocks.select(*HINTS), "fp", buckets)
        store.append(version, "resolved", rows.select("file_id", F.col("block_no").cast("int").alias("block_no"), "fp").join(best, "fp").select("file_id", "block_no", "fp", *ADDRESS))
        hinted = [F.col(c) if c in manifest.columns else F.lit(None).cast(kind).alias(c) for c, kind in (("expires_on", "date"), ("reads_pico", "bigint"))]
        store.append(version, "files", manifest.join(ready, ["system_id", "file_id"], "left_semi").select("system_id", "file_id", *hinted))
        done = uploads.groupBy("promoted").count().collect()
        counts = {"new_blocks": sum(r["count"] for r in done if not r["promoted"]), "promoted": sum(r["count"] for r in done if r["promoted"]), "ready_files": ready.count(), "missing_containers": n_missing}
        store.commit(version, counts)
        return Report(version, counts)
    finally:
        store.unlock()


def _promoted(store: MetaStore, blocks: DataFrame, known: DataFrame, prices: dict[str, Price], capacity: int, today: str, expected_refs: int) -> DataFrame:
    """Known blocks for which a second copy in the type that is cheapest to read pays, by what all references together say."""
    hot = min(prices, key=lambda t: (prices[t].retrieval, prices[t].get))
    types = known.groupBy("fp").agg(F.collect_set("storage_type").alias("types"))
    only = types.where(~F.array_contains("types", hot)).select("fp", F.array_min("types").alias("held"))
    touched = of_blocks(store, "hints", blocks).join(only.select("fp"), "fp", "left_semi")
    owners = blocks.join(only, "fp")
    both = folded(touched.select(*HINTS).union(owners.select(*HINTS)))
    rated = adjust_hints(expected(both, today), expected_refs).join(owners.drop("refs", "expires_on", "reads_pico"), "fp")
    out = None
    for t in sorted(set(prices) - {hot}):
        better = promotions(rated.where(F.col("held") == t), prices[hot], prices[t], capacity)
        one = better.select(*(F.col(c) for c in blocks.columns), F.lit(True).alias("promoted"), F.lit(hot).alias("storage_type"))
        out = one if out is None else out.union(one)
    return out


def gc_run(store: MetaStore, as_of: str, strategy: str, capacity: int, price: Price | dict[str, Price] | None = None, gc_every: int = 30, objects: str | None = None, buckets: int = 16, delete_now: bool = True) -> Report:
    """One gc run: drop expired files, mark, drop needless copies, decide, relocate, publish; objects go last.

    With several prices and the strategy expiry_aware a container is also rewritten where moving its blocks to other types
    saves more than it costs; other strategies look at each container in its own type. Dead blocks stay in the index while
    their container does, so that a later run may find them again. With objects, the new containers are written before the
    new version is published and the old ones deleted after it; should that break off, or without delete_now (restores of the
    version before then go on reading), the next run deletes them.
    """
    prices = price if isinstance(price, dict) else {(price or COLD_ONLY["cold"]).storage_type: price or COLD_ONLY["cold"]}
    store.lock("gc")
    try:
        before = store.current()
        if objects and before:
            sweep(store, objects)
        version = store.begin()
        addresses, resolved, files = (dataset(store, n, before) for n in ("addresses", "resolved", "files"))
        keep = gc.expire_files(files, as_of)
        store.write(version, "live", gc.mark_live(resolved, keep).select(*HINTS), "fp", buckets, own=True)
        live = store.read("live", version)
        store.renew()
        outlook = expected(live, as_of)
        copies = addresses.withColumn("surplus", F.lit(False))
        if len(prices) > 1:
            run = {t: run_cost(p, F.col("n_bytes"), F.col("days"), F.col("reads_day")) for t, p in prices.items()}
            priced = addresses.join(outlook.select("fp", "days", "reads_day"), "fp").withColumn("units", F.coalesce(*(F.when(F.col("storage_type") == t, c) for t, c in run.items())))
            spare = gc.drop_extra_copies(priced.select("fp", "storage_type", "units")).select("fp", "storage_type", F.lit(True).alias("spare")).distinct()
            copies = addresses.join(spare, ["fp", "storage_type"], "left").withColumn("surplus", F.coalesce("spare", F.lit(False))).select("fp", *ADDRESS, "surplus")
        store.write(version, "copies", copies.select("fp", *ADDRESS, "surplus"), "fp", buckets, own=True)
        copies = store.read("copies", version)
        keys = ["system_id", "shard", "ordinal", "container_id", "storage_type"]
        state = gc.container_liveness(copies, live, keys)
        needed = copies.where(~F.col("surplus")).join(outlook, "fp")
        if len(prices) > 1 and strategy == "expiry_aware":
            decisions, moves = gc.decide_tiered(needed, state, prices, capacity, as_of, gc_every, keys)
        else:
            decisions, moves = gc.decide(state, strategy, prices, capacity, as_of, gc_every), needed.withColumn("dest", F.col("storage_type"))
        store.write(version, "decisions", decisions, own=True)
        decisions = store.read("decisions", version)
        again = decisions.where("action = 'rewrite'").select("container_id")
        # Relocation in the order of the old places, by system and type.
        place = ["container_id", "offset", "storage_type"]
        moving = moves.join(again, "container_id", "left_semi").select("fp", "n_bytes", "system_id", *(F.col(c).alias(f"old_{c}") for c in place), F.col("dest").alias("storage_type"), F.col("ordinal").alias("reg_seq"), F.col("container_id").alias("file_id"), F.col("offset").alias("block_no"))
        packed = pack_containers(moving, capacity, "system", keys=("system_id", "storage_type")).withColumn("shard", F.concat(F.lit(f"v{version}-"), "storage_type"))
        named = packed.withColumn("container_id", container_id(F.lit(f"v{version}"), "system_id", "shard", F.col("ordinal").cast("string")))
        store.write(version, "moves", named.select("fp", *(f"old_{c}" for c in place), *[c for c in ADDRESS if c != "created_on"], F.lit(as_of).cast("date").alias("created_on")), own=True)
        moved = store.read("moves", version)
        if objects:
            old = moved.select(F.col("container_id").alias("to"), F.col("offset").alias("to_offset"), F.col("old_container_id").alias("container_id"), F.col("old_offset").alias("offset"), "n_bytes")
            write_rows(read_blocks(store.spark, objects, old).select(F.col("to").alias("container_id"), F.col("to_offset").alias("offset"), "payload"), objects)
        store.renew()
        stays = copies.join(decisions.where("action <> 'keep'").select("container_id"), "container_id", "left_anti")
        store.write(version, "addresses", stays.select("fp", *ADDRESS).union(moved.select("fp", *ADDRESS)), "fp", buckets)
        store.write(version, "hints", live, "fp", buckets)
        store.write(version, "resolved", _readdressed(resolved.join(keep.select("file_id"), "file_id", "left_semi"), moved, copies, stays))
        store.write(version, "files", keep)
        store.write(version, "deleted", decisions.where("action <> 'keep'").select("container_id"))
        counts = {r["action"]: r["count"] for r in decisions.groupBy("action").count().collect()} | {"moved_blocks": moved.count()}
        if len(prices) > 1:
            counts["migrated"] = moved.where("storage_type <> old_storage_type").count()
            counts["dropped_copies"] = copies.where("surplus").join(live, "fp", "left_semi").count()
        store.commit(version, counts)
        if objects and delete_now:
            sweep(store, objects)
        return Report(version, counts)
    finally:
        store.unlock()


def _readdressed(resolved: DataFrame, moved: DataFrame, copies: DataFrame, stays: DataFrame) -> DataFrame:
    """Recipes whose copies have moved, or are needless, with the address that the block has now; all others as they are."""
    kept = stays.where(~F.col("surplus")).select("fp", *ADDRESS).union(moved.select("fp", *ADDRESS))
    spare = copies.where("surplus").select("fp", F.col("container_id").alias("was")).join(kept, "fp")
    new = moved.select("fp", F.col("old_container_id").alias("was"), *ADDRESS).union(spare.select("fp", "was", *ADDRESS))
    told = new.select("fp", F.col("was").alias("container_id"), F.struct(*ADDRESS).alias("now"))
    met = resolved.join(told, ["fp", "container_id"], "left")
    return met.select("file_id", "block_no", "fp", *(F.when(F.col("now").isNotNull(), F.col(f"now.{c}")).otherwise(F.col(c)).alias(c) for c in ADDRESS))


def sweep(store: MetaStore, objects: str) -> int:
    """Delete the objects of containers that the last gc run gave up; to be repeated at will."""
    return delete_containers(objects, store.read("deleted")) if store.has("deleted") else 0


def restore_file(store: MetaStore, file_ids: list[str] | None = None, version: int | None = None) -> DataFrame:
    """The plan to restore files (None: all) from a version that later runs do not change; needs no lock."""
    return restore_plan(store.read("resolved", version), file_ids)


def restore_bytes(store: MetaStore, objects: str, file_ids: list[str] | None = None, version: int | None = None) -> DataFrame:
    """(file_id, block_no, file_offset, n_bytes, payload): the files' bytes, read as ranges of the containers that hold them."""
    return read_blocks(store.spark, objects, restore_file(store, file_ids, version).select("file_id", "block_no", "file_offset", "container_id", "offset", "n_bytes")).drop("container_id", "offset")
