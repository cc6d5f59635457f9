"""Dedup runs, the store and restores: what must hold however the data look."""

import os
import random
from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from tierfold.functions.chunking import chunk_content_defined, chunk_delimited, chunk_fixed, content_cuts, fingerprint
from tierfold.operators.containers import next_fit, pack_containers, pack_next_fit
from tierfold.operators.dedup import collapse, first_appearance, first_appearance_packed, select_new_blocks, unpack_owner
from tierfold.operators.prefix import sums_before
from tierfold.operators.recipes import expand_levels, expand_tree, resolve_tree
from tierfold.operators.restore import coalesce_requests, restore_plan
from tierfold.plans.dedup_run import plan_dedup
from tierfold.plans.lifecycle import dedup_run, gc_run, index_of, of_blocks, restore_bytes, restore_file, sweep
from tierfold.pricing import BOOKS
from tierfold.sources import fixtures as X
from tierfold.sources.blocks import container_names, read_blocks, write_containers
from tierfold.sources.store import LockedError, MetaStore

TEXTS = {"a": "one two three four", "b": "", "c": "xyxyxyxyxy", "d": "one two three five", "e": "größe 😀 ok", "f": "z"}


def recipes(spark, texts=None, size=2, seq=None):
    rows = [("s" + str(i % 2), k, i if seq is None else seq, t) for i, (k, t) in enumerate((texts or TEXTS).items())]
    df = spark.createDataFrame(rows, "system_id string, file_id string, reg_seq bigint, text string")
    blocks = chunk_fixed(df, ["system_id", "file_id", "reg_seq"], "text", size)
    recipe = blocks.withColumn("fp", fingerprint("payload")).drop("payload").withColumn("expires_on", F.lit("2001-01-01").cast("date")).withColumn("reads_pico", F.lit(5).cast("bigint"))
    manifest = df.select("system_id", "file_id", F.ceil(F.length("text") / size).cast("bigint").alias("declared_blocks"), F.lit("2001-01-01").cast("date").alias("expires_on"))
    return manifest, recipe, blocks


def test_chunkers(spark):
    df = spark.createDataFrame([(1, "ab\n\ncd"), (2, ""), (3, None)], "id int, t string")
    assert [(r.id, r.block_no, r.payload) for r in chunk_delimited(df, ["id"], "t").collect()] == [(1, 0, "ab"), (1, 1, ""), (1, 2, "cd")]
    assert [r.payload for r in chunk_fixed(df, ["id"], "t", 4).orderBy("block_no").collect()] == ["ab\n\n", "cd"]
    data = os.urandom(20000)
    ends = content_cuts(data, 64, 256, 1024)
    sizes = [b - a for a, b in zip([0, *ends], ends, strict=False)]
    assert sum(sizes) == len(data) and max(sizes) <= 1024 and min(sizes[:-1]) >= 64
    shifted = {data[a:b] for a, b in zip([0, *ends], ends, strict=False)} & {(b"xyz" + data)[a:b] for a, b in zip([0, *content_cuts(b"xyz" + data, 64, 256, 1024)], content_cuts(b"xyz" + data, 64, 256, 1024), strict=False)}
    assert len(shifted) > len(ends) * 0.8
    got = chunk_content_defined(df, ["id"], "t").collect()
    assert [(r.id, bytes(r.payload)) for r in got] == [(1, b"ab\n\ncd")]


def test_packed_owner_is_first_appearance(spark):
    _, recipe, _ = recipes(spark)
    seq, block = unpack_owner()
    fast = {(bytes(r.fp), r.s, r.b) for r in first_appearance_packed(recipe, 16).select("fp", seq.alias("s"), block.alias("b")).collect()}
    assert fast == {(bytes(r.fp), r.reg_seq, r.block_no) for r in first_appearance(recipe).collect()}


def test_equal_registration_is_broken_by_file(spark):
    _, recipe, _ = recipes(spark, seq=3)
    owners = {bytes(r.fp): r.file_id for r in first_appearance(recipe).collect()}
    want = {}
    for r in sorted(recipe.collect(), key=lambda r: (r.file_id, r.block_no)):
        want.setdefault(bytes(r.fp), r.file_id)
    assert owners == want


def test_plan_is_sound(spark):
    manifest, recipe, _ = recipes(spark)
    index = recipe.where("file_id = 'f'").select("fp").distinct()
    plan = plan_dedup(manifest, recipe, index, 5)
    uploads = [bytes(r.fp) for r in plan.upload.collect()]
    assert len(uploads) == len(set(uploads)) and not set(uploads) & {bytes(r.fp) for r in index.collect()}
    used = plan.placed.groupBy("system_id", "shard", "ordinal").agg(F.sum("n_bytes").alias("n"), F.max("n_bytes").alias("m")).collect()
    assert all(r.n < 5 + r.m for r in used)
    again = plan_dedup(manifest, recipe, plan.addresses, 5)
    assert again.new.count() == 0
    text = plan.resolved._jdf.queryExecution().toString()
    assert "Python" not in text and "CartesianProduct" not in text


def test_order_of_arrival_and_splits(spark):
    manifest, recipe, _ = recipes(spark)
    index = recipe.limit(0).select("fp")
    whole = {bytes(r.fp) for r in select_new_blocks(collapse(recipe), index).collect()}
    first = collapse(recipe.where("file_id < 'c'"))
    second = select_new_blocks(collapse(recipe.where("file_id >= 'c'").repartition(3)), first.select("fp"))
    assert whole == {bytes(r.fp) for r in first.collect()} | {bytes(r.fp) for r in second.collect()}


def test_incomplete_recipe_leaves_no_trace(spark):
    manifest, recipe, _ = recipes(spark)
    plan = plan_dedup(manifest, recipe.where("NOT (file_id = 'a' AND block_no = 3)"), recipe.limit(0).select("fp"), 100)
    assert "a" not in {r.file_id for r in plan.resolved.select("file_id").distinct().collect()}


def test_next_fit_keeps_capacity(spark):
    _, recipe, _ = recipes(spark, size=3)
    owners = first_appearance(recipe)
    tight = pack_next_fit(owners, 7, "system").groupBy("system_id", "ordinal").agg(F.sum("n_bytes").alias("n")).collect()
    assert all(r.n <= 7 for r in tight)
    full = pack_containers(owners, 6, "file").where("file_id = 'a'").orderBy("block_no").collect()
    assert [r.ordinal for r in full] == sorted(r.ordinal for r in full)


def test_sums_before(spark):
    rng = random.Random(1)
    rows = [(g, k, rng.randint(0, 50)) for g in "abc" for k in rng.sample(range(-300, 10**7), 400)] + [("d", 7, 1)]
    for width, levels in ((4, 3), (1000, 1), (4096, 2)):
        got = {(r.g, r.k): r.s for r in sums_before(spark.createDataFrame(rows, "g string, k bigint, v bigint"), ["g"], "k", "v", "s", width, levels).collect()}
        assert got == {(g, k): sum(v for h, j, v in rows if h == g and j < k) for g, k, _ in rows}


def test_next_fit_by_search():
    rng = random.Random(2)
    for _ in range(50):
        sizes, cap = [rng.choice([0, 1, 3, 7, 12]) for _ in range(rng.randint(1, 60))], 10
        got = list(zip(*(x.tolist() for x in next_fit(np.array(sizes), cap)), strict=True))
        boxes = {}
        for (b, off), n in zip(got, sizes, strict=True):
            assert off == boxes.get(b, 0)
            boxes[b] = off + n
        assert all(v <= cap or v in sizes for v in boxes.values()) and [b for b, _ in got] == sorted(b for b, _ in got)
        assert all(boxes[b] + next(n for (c, _), n in zip(got, sizes, strict=True) if c == b + 1) > cap for b in range(len(boxes) - 1))


def test_tree_equals_flat(spark):
    _, recipe, _ = recipes(spark, size=1)
    roots, segments = resolve_tree(recipe.select("file_id", "block_no", "fp"), 3)
    flat = {(r.file_id, r.block_no, bytes(r.fp)) for r in recipe.collect()}
    assert flat == {(r.file_id, r.block_no, bytes(r.fp)) for r in expand_tree(roots, segments, 3).collect()}
    edges = spark.createDataFrame([("r", "x"), ("r", "y"), ("x", "l1"), ("y", "l1"), ("y", "l2")], "parent string, child string")
    leaves = expand_levels(spark.createDataFrame([("r",)], "root string"), edges, 4).collect()
    assert {r.leaf for r in leaves} == {"l1", "l2"}


def test_requests_bounded(spark):
    _, recipe, _ = recipes(spark, size=1)
    placed = pack_containers(first_appearance(recipe), 4)
    resolved = recipe.select("file_id", "block_no", "fp", "n_bytes").join(placed.select("fp", "system_id", "shard", "ordinal", "offset"), "fp")
    assert all(r.requests <= r.blocks and r.containers <= r.requests for r in coalesce_requests(restore_plan(resolved)).collect())


def payloads(blocks):
    return blocks.withColumn("fp", fingerprint("payload")).groupBy("fp").agg(F.min("payload").alias("payload"))


def restored(spark, store, blocks, version=None):
    plan = restore_file(store, list(TEXTS), version).join(payloads(blocks), "fp")
    return {r.file_id: r.t for r in plan.groupBy("file_id").agg(F.array_join(F.array_sort(F.collect_list(F.struct("block_no", "payload")))["payload"], "").alias("t")).collect()}


def part_of(manifest, recipe, names):
    return manifest.where(F.col("file_id").isin(names)), recipe.where(F.col("file_id").isin(names))


def shorten(store, names, day="2000-01-01"):
    """A version in which these files expire early."""
    version = store.begin()
    files = store.read("files", store.current())
    store.write(version, "files", files.withColumn("expires_on", F.when(F.col("file_id").isin(names), F.lit(day).cast("date")).otherwise(F.col("expires_on"))))
    store.commit(version)


def test_lifecycle(spark, tmp_path):
    manifest, recipe, blocks = recipes(spark)
    store = MetaStore(spark, str(tmp_path / "store"))
    one = dedup_run(store, *part_of(manifest, recipe, ["a", "c"]), "2000-01-01", 6)
    assert one.version == 1 and one.counts["ready_files"] == 2
    two = dedup_run(store, *part_of(manifest, recipe, ["d", "e", "f"]), "2000-02-01", 6)
    want = {k: v for k, v in TEXTS.items() if v}
    assert two.version == 2 and restored(spark, store, blocks) == want
    # A run that dies before its commit changes nothing.
    dead = store.begin()
    store.write(dead, "addresses", recipe.limit(0).select("fp"))
    assert MetaStore(spark, store.root).current() == 2 and restored(spark, store, blocks, 2) == want
    # Removal of files and gc: what remains restores, the pinned version too.
    shorten(store, ["a", "e"])
    report = gc_run(store, "2000-06-01", "live_below_99", 6)
    assert report.counts.get("delete", 0) + report.counts.get("rewrite", 0) > 0
    assert restored(spark, store, blocks) == {k: v for k, v in want.items() if k not in ("a", "e")}
    assert restored(spark, store, blocks, 2) == want
    index = {(bytes(r.fp), r.container_id, r.offset) for r in index_of(store).collect()}
    assert {(bytes(r.fp), r.container_id, r.offset) for r in store.read("resolved").collect()} <= index
    # Where nothing has died since, no container is rewritten again and again.
    assert gc_run(store, "2000-06-01", "live_below_99", 6).counts.get("rewrite", 0) == 0
    # Cleanup keeps what kept versions refer to.
    store.cleanup(2)
    assert restored(spark, store, blocks) == {k: v for k, v in want.items() if k not in ("a", "e")}


def contents(store):
    """What a version holds, without the names that come from run numbers."""
    index = sorted((bytes(r.fp), r.system_id, r.n_bytes, r.refs, r.reads_pico, r.expires_on) for r in index_of(store).collect())
    return index, sorted((r.file_id, r.block_no, bytes(r.fp)) for r in store.read("resolved").collect()), sorted((r.system_id, r.file_id) for r in store.read("files").collect())


def test_same_input_twice_changes_nothing(spark, tmp_path):
    manifest, recipe, _ = recipes(spark)
    store = MetaStore(spark, str(tmp_path / "store"))
    dedup_run(store, manifest, recipe, "2000-01-01", 6)
    before = contents(store)
    again = dedup_run(store, manifest, recipe, "2000-01-02", 6)
    assert again.version == 0 and store.current() == 1 and contents(store) == before
    # Old files among new ones count once, and so does a file that is registered twice.
    text = {"a": TEXTS["a"], "g": "three four five"}
    m2, r2, _ = recipes(spark, text)
    dedup_run(store, m2.union(m2.where("file_id = 'g'")), r2, "2000-01-03", 6)
    assert len(store.read("resolved").where("file_id = 'a'").collect()) == len(recipe.where("file_id = 'a'").collect())
    assert store.read("files").where("file_id IN ('a', 'g')").count() == 2


def test_a_run_opens_no_old_recipe(spark, tmp_path):
    """The older version's recipes are not even there while a run goes on; its result refers to them."""
    manifest, recipe, blocks = recipes(spark)
    store = MetaStore(spark, str(tmp_path / "store"))
    dedup_run(store, *part_of(manifest, recipe, ["a", "c"]), "2000-01-01", 6)
    os.rename(tmp_path / "store/v1/resolved", tmp_path / "away")
    dedup_run(store, *part_of(manifest, recipe, ["d", "e", "f"]), "2000-02-01", 6)
    os.rename(tmp_path / "away", tmp_path / "store/v1/resolved")
    assert store.parts("resolved") == ["v1/resolved", "v2/resolved"] and store.parts("addresses") == ["v1/addresses", "v2/addresses"]
    assert restored(spark, store, blocks) == {k: v for k, v in TEXTS.items() if v}


def test_addresses_are_not_moved(spark, tmp_path):
    manifest, recipe, _ = recipes(spark)
    store = MetaStore(spark, str(tmp_path / "store"))

    def moves(store):
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        try:
            return of_blocks(store, "addresses", store.read("blocks"))._jdf.queryExecution().executedPlan().toString().count("Exchange")
        finally:
            spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")

    for names in (["a", "c"], ["d"], ["e"]):
        dedup_run(store, *part_of(manifest, recipe, names), "2000-01-01", 6, buckets=4)
        assert moves(store) == 0
    # Another session finds the buckets too.
    for path in store.parts("addresses"):
        spark.sql(f"DROP TABLE {store._table(path)}")
    assert moves(MetaStore(spark, store.root)) == 0


def test_a_run_that_breaks_off_is_repeated(spark, tmp_path, monkeypatch):
    """A run that breaks off at one step after the other, and at last goes through, ends as one that never did."""
    manifest, recipe, _ = recipes(spark)
    clean = MetaStore(spark, str(tmp_path / "clean"))
    dedup_run(clean, *part_of(manifest, recipe, ["a", "c"]), "2000-01-01", 6)
    store = MetaStore(spark, str(tmp_path / "store"))
    dedup_run(store, *part_of(manifest, recipe, ["a", "c"]), "2000-01-01", 6)
    dedup_run(clean, manifest, recipe, "2000-02-01", 6)
    real = {n: getattr(MetaStore, n) for n in ("write", "append", "commit")}

    def broken(name, step):
        def f(self, version, what=None, *args, **more):
            if step in (what, name):
                raise OSError("the machine is gone")
            return real[name](self, version, what, *args, **more)

        return f

    for step in ("blocks", "upload", "addresses", "resolved", "commit"):
        with monkeypatch.context() as m:
            for n in real:
                m.setattr(MetaStore, n, broken(n, step))
            with pytest.raises(OSError, match="gone"):
                dedup_run(store, manifest, recipe, "2000-02-01", 6)
        assert store.current() == 1
    dedup_run(store, manifest, recipe, "2000-02-01", 6)
    assert contents(store) == contents(clean)


def test_a_worker_that_dies(spark, tmp_path):
    """A Python worker is killed while recipes are read; the run fails, leaves the valid version, and its repetition ends alike."""
    manifest, recipe, _ = recipes(spark)
    flag = str(tmp_path / "killed")

    def deadly(batches):
        import signal

        for b in batches:
            if not os.path.exists(flag):
                open(flag, "w").close()
                os.kill(os.getpid(), signal.SIGKILL)
            yield b

    store, clean = MetaStore(spark, str(tmp_path / "store")), MetaStore(spark, str(tmp_path / "clean"))
    with pytest.raises(Exception, match="(?i)crash|worker|EOF"):
        dedup_run(store, manifest, recipe.mapInPandas(deadly, recipe.schema), "2000-01-01", 6)
    assert store.current() == 0
    dedup_run(store, manifest, recipe.mapInPandas(deadly, recipe.schema), "2000-01-01", 6)
    dedup_run(clean, manifest, recipe, "2000-01-01", 6)
    assert contents(store) == contents(clean)


def test_uploads_that_lack_hold_files_back(spark, tmp_path):
    manifest, recipe, blocks = recipes(spark)
    store = MetaStore(spark, str(tmp_path / "store"))
    report = dedup_run(store, manifest, recipe, "2000-01-01", 6, lambda plan: plan.where("system_id = 's0' AND ordinal = 0"))
    assert report.counts["missing_containers"] > 0
    files = {r.file_id for r in store.read("files").collect()}
    got = restored(spark, store, blocks)
    assert {k: TEXTS[k] for k in got} == got and set(got) <= files < set(TEXTS)
    # All blocks of what arrived are in the index, so that the next run uploads only what is not there.
    plan = store.read("upload")
    arrived = {bytes(r.fp) for r in plan.where("system_id = 's0' AND ordinal = 0").collect()}
    assert {bytes(r.fp) for r in index_of(store).collect()} == arrived
    later = dedup_run(store, manifest, recipe, "2000-01-02", 6)
    assert later.counts["new_blocks"] == plan.count() - len(arrived)
    assert restored(spark, store, blocks) == {k: v for k, v in TEXTS.items() if v}


def test_lock(spark, tmp_path):
    store, other = MetaStore(spark, str(tmp_path / "store")), MetaStore(spark, str(tmp_path / "store"))
    store.lock("dedup")
    with pytest.raises(LockedError):
        other.lock("gc")
    store.unlock()
    other.lock("gc")
    other.unlock()
    # A lock past its time is taken over, and the run that held it cannot publish any more.
    slow = MetaStore(spark, store.root, lock_seconds=0.0)
    slow.lock("dedup")
    version = slow.begin()
    other.lock("gc")
    with pytest.raises(LockedError):
        slow.commit(version)
    slow.unlock()
    with pytest.raises(LockedError):
        store.lock("dedup")
    other.renew()
    other.unlock()
    store.lock("dedup")
    store.unlock()


def restored_bytes(spark, store, objects):
    rows = restore_bytes(store, objects).orderBy("file_id", "block_no").collect()
    text = {}
    for r in rows:
        text[r.file_id] = text.get(r.file_id, b"") + bytes(r.payload)
    return {k: v.decode() for k, v in text.items()}


def test_two_types_and_bytes(spark, tmp_path):
    """Placement, promotion, demotion, needless copies, objects that are written, moved and deleted."""
    manifest, recipe, blocks = recipes(spark)
    # Blocks of two bytes: requests would cost more than all else, so they are free.
    prices = {t: replace(BOOKS["A"][t], put=0, get=0) for t in ("hot", "cold")}
    reads = F.when(F.col("file_id").isin("d"), F.lit(10**13)).otherwise(F.lit(0)).cast("bigint")
    manifest, recipe = manifest.withColumn("reads_pico", reads), recipe.withColumn("reads_pico", reads)
    store, objects = MetaStore(spark, str(tmp_path / "store")), str(tmp_path / "objects")
    run = lambda names, day: dedup_run(store, *part_of(manifest, recipe, names), day, 6, prices=prices, payloads=payloads(blocks), objects=objects, expected_refs=1)
    run(["a", "c", "e", "f"], "2000-01-01")
    assert {r.storage_type for r in store.read("addresses").collect()} == {"cold"}
    old = {bytes(r.fp) for r in recipe.where("file_id = 'a'").collect()}
    report = run(["d"], "2000-02-01")
    shared = old & {bytes(r.fp) for r in recipe.where("file_id = 'd'").collect()}
    copies = {}
    for r in store.read("addresses").collect():
        copies.setdefault(bytes(r.fp), []).append(r.storage_type)
    assert report.counts["promoted"] == len(shared) > 0 and all(sorted(copies[f]) == ["cold", "hot"] for f in shared)
    assert {r.storage_type for r in store.read("resolved").where("file_id = 'd'").collect()} == {"hot"}
    assert {r.storage_type for r in store.read("resolved").where("file_id = 'a'").collect()} == {"cold"}
    want = {k: v for k, v in TEXTS.items() if v}
    assert restored_bytes(spark, store, objects) == want
    # Gc with both copies wanted hot: the cold copies are needless.
    report = gc_run(store, "2000-03-01", "expiry_aware", 6, prices, objects=objects)
    assert report.counts["dropped_copies"] == len(shared)
    assert {r.storage_type for r in store.read("resolved").where("file_id = 'a'").collect()} >= {"hot"}
    assert restored_bytes(spark, store, objects) == want
    # File d goes, and with it the reads: what is left moves to cold where that pays, and the old objects are deleted.
    shorten(store, ["d"])
    there = set(container_names(objects))
    report = gc_run(store, "2000-12-01", "expiry_aware", 6, prices, objects=objects, delete_now=False)
    assert set(container_names(objects)) >= there
    gone = {r.container_id for r in store.read("deleted").collect()}
    assert gone and gone <= there and report.counts["migrated"] > 0
    dedup_run(store, *part_of(manifest, recipe, ["f"]), "2000-12-02", 6, prices=prices)
    sweep(store, objects)
    sweep(store, objects)
    assert not gone & set(container_names(objects))
    assert restored_bytes(spark, store, objects) == {k: v for k, v in want.items() if k != "d"}
    named = {r.container_id for r in store.read("addresses").collect()}
    assert named == set(container_names(objects))  # nothing is out of reach


def test_container_objects_roundtrip(spark, tmp_path):
    manifest, recipe, blocks = recipes(spark)
    plan = plan_dedup(manifest, recipe, recipe.limit(0).select("fp"), 6)
    path = str(tmp_path / "objects")
    write_containers(plan.placed, payloads(blocks), path, 2)
    write_containers(plan.placed, payloads(blocks), path, 2)  # a repeated run writes the same objects
    assert len(os.listdir(path)) == plan.placed.select("container_id").distinct().count()
    rows = read_blocks(spark, path, plan.resolved).orderBy("file_id", "block_no").collect()
    text = {}
    for r in rows:
        text[r.file_id] = text.get(r.file_id, b"") + bytes(r.payload)
    assert {k: v.decode() for k, v in text.items()} == {k: v for k, v in TEXTS.items() if v}


def test_bucketed_index_is_not_moved(spark):
    keys = X.initial_load(spark, "/root/testdata/sf0.001").select(F.hex("fp").alias("fp"))
    keys.write.mode("overwrite").bucketBy(4, "fp").sortBy("fp").saveAsTable("bucketed_index")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = keys.distinct().join(spark.table("bucketed_index"), "fp", "left_anti")._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert plan.count("Exchange hashpartitioning") == 1
