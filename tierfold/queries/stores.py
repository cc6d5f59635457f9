"""Whole runs against a store (M24-M30, M44-M46, M58-M69): what the published datasets hold after them."""

from __future__ import annotations

from pyspark.sql import functions as F

from tierfold.functions.chunking import hexed
from tierfold.plans.lifecycle import dedup_run, gc_run, index_of, restore_bytes
from tierfold.pricing import BOOKS
from tierfold.queries.places import CHOICE, costs_sql, insert_sql, run_sql
from tierfold.queries.registry import query
from tierfold.sources import fixtures as X
from tierfold.sources.fixtures import DOC_CAPACITY, packed_sql, with_ctes
from tierfold.sources.scratch import scratch
from tierfold.sources.store import MetaStore

COLD = BOOKS["A"]["cold"]
PRICES = {t: BOOKS["A"][t] for t in ("cold", "hot")}
#: Days of the first and second run and of gc; the second run's containers are younger than cold storage's minimum then.
FIRST, SECOND, GC_DAY, EVERY = "2000-03-01", "2000-06-30", "2000-08-15", 30
#: Smaller containers than elsewhere, of which some lose all their blocks and some most.
SMALL = 1024


def inputs(spark, sf, which=None, reads=1):
    manifest, recipe = X.doc_manifest(spark, sf), X.doc_recipes(spark, sf)
    out = [df.withColumn("reads_pico", F.col("reads_pico") * reads) for df in (manifest, recipe)]
    return [df.where(which) for df in out] if which else out


def two_runs(spark, sf, prices=None, reads=1, capacity=SMALL, **more):
    """A store after two thirds of the documents (with `reads` times their labels' reads), then all of them: the first come
    again and change nothing."""
    store = MetaStore(spark, scratch(spark, "store"))
    dedup_run(store, *inputs(spark, sf, "reg_seq % 3 <> 0", reads), FIRST, capacity, prices=prices, expected_refs=1, **more)
    dedup_run(store, *inputs(spark, sf), SECOND, capacity, prices=prices, expected_refs=1, **more)
    return store


RUN = "CASE WHEN reg_seq % 3 <> 0 THEN 1 ELSE 2 END"
TWO_RUNS = f"""runs AS (SELECT *, {RUN} AS run FROM raw),
first_seen AS (SELECT * FROM runs QUALIFY row_number() OVER (PARTITION BY fp ORDER BY run, reg_seq, file_id, block_no) = 1),
placed2 AS ({packed_sql("first_seen", SMALL, "'v' || run || '-cold'")}),
hints2 AS (SELECT fp, count(*) AS refs, max(e) AS expires_on, CAST(sum(q) AS BIGINT) AS reads_pico FROM (SELECT fp, file_id, max(expires_on) AS e, max(reads_pico) AS q FROM raw GROUP BY 1, 2) GROUP BY 1)"""


def two_runs_sql(last, joint=""):
    return with_ctes("raw", "").rstrip() + ",\n" + TWO_RUNS + joint + "\n" + last


INDEX = "fp, system_id, shard, ordinal, offset_bytes, n_bytes, refs, expires_on, reads_pico"


def shown(index):
    return index.withColumn("fp", hexed("fp")).withColumnRenamed("offset", "offset_bytes").select(*INDEX.split(", "))


@query("store_after_two_runs", two_runs_sql("SELECT p.fp, p.system_id, p.shard, p.ordinal, p.off AS offset_bytes, p.n_bytes, h.refs, h.expires_on, h.reads_pico FROM placed2 p JOIN hints2 h ON h.fp = p.fp"))
def _(spark, sf):
    """The index: where each block is and what both runs know of it."""
    return shown(index_of(two_runs(spark, sf)))


@query("store_after_repeat", with_ctes("raw", "SELECT file_id, count(*) AS entries, count(DISTINCT fp) AS blocks, CAST(sum(n_bytes) AS BIGINT) AS n_bytes FROM raw GROUP BY 1"))
def _(spark, sf):
    """Recipes by file after the second run has come a second time: as after once."""
    store = two_runs(spark, sf)
    dedup_run(store, *inputs(spark, sf), SECOND, SMALL)
    return store.read("resolved").groupBy("file_id").agg(F.count(F.lit(1)).alias("entries"), F.count_distinct("fp").alias("blocks"), F.sum("n_bytes").alias("n_bytes"))


@query("store_tiered", with_ctes("blocks", f"SELECT fp, {CHOICE} FROM ({costs_sql()})"))
def _(spark, sf):
    """The storage type of each block after one run with two types."""
    store = MetaStore(spark, scratch(spark, "store"))
    dedup_run(store, *inputs(spark, sf), SECOND, DOC_CAPACITY, prices=PRICES, expected_refs=1)
    return store.read("addresses").select(hexed("fp").alias("fp"), "storage_type")


def told_sql(day, rows, reads="reads_pico"):
    return f"""SELECT fp, max(n) AS n_bytes, count(*) AS refs, greatest(CAST(coalesce(max(e) - DATE '{day}', 365) AS BIGINT), 0) AS days, coalesce(CAST(sum(q) AS DOUBLE), 0) / 1e12 AS reads_day
      FROM (SELECT fp, file_id, max(n_bytes) AS n, max(expires_on) AS e, max({reads}) AS q FROM runs WHERE {rows} GROUP BY 1, 2) GROUP BY 1"""


@query("store_promoted", two_runs_sql(f"""SELECT b.fp, 'hot' AS storage_type FROM (SELECT *, {insert_sql(PRICES['hot'])} + {run_sql(PRICES['hot'])} AS h, {run_sql(PRICES['cold'])} AS c FROM ({told_sql(SECOND, 'true', 'CASE run WHEN 2 THEN reads_pico ELSE 0 * reads_pico END')})) b
  JOIN (SELECT fp FROM (SELECT *, {CHOICE} FROM ({costs_sql('(' + told_sql(FIRST, 'run = 1', '0 * reads_pico') + ')')})) WHERE storage_type = 'cold') o ON o.fp = b.fp WHERE h < c AND b.fp IN (SELECT fp FROM runs WHERE run = 2)"""))
def _(spark, sf):
    """Second copies that the second run adds, of blocks that nothing read before."""
    store = two_runs(spark, sf, PRICES, 0, DOC_CAPACITY)
    return store.read("upload").where("promoted").select(hexed("fp").alias("fp"), "storage_type")


def gc_sql(last, strategy="expiry_aware"):
    pays = f"rewrite_units < dead_bytes * {COLD.byte_day} * horizon_days" if strategy == "expiry_aware" else f"live_bytes * 100 < {strategy.rpartition('_')[2]} * {SMALL} AND dead_bytes > 0"
    fee = f"(live_bytes + dead_bytes) * greatest({COLD.min_days} - (DATE '{GC_DAY}' - CASE WHEN starts_with(shard, 'v1') THEN DATE '{FIRST}' ELSE DATE '{SECOND}' END), 0) * {COLD.byte_day}"
    horizon = f"coalesce(CAST(ceil(greatest(until - DATE '{GC_DAY}', 0) / {EVERY}) * {EVERY} AS BIGINT), 0)"
    return two_runs_sql(f"""live2 AS (SELECT fp, count(DISTINCT file_id) AS refs, max(expires_on) AS expires_on FROM raw WHERE expires_on IS NULL OR expires_on > DATE '{GC_DAY}' GROUP BY 1),
state2 AS (SELECT p.system_id, p.shard, p.ordinal, CAST(coalesce(sum(p.n_bytes) FILTER (l.fp IS NOT NULL), 0) AS BIGINT) AS live_bytes, CAST(coalesce(sum(p.n_bytes) FILTER (l.fp IS NULL), 0) AS BIGINT) AS dead_bytes, max(l.expires_on) AS until FROM placed2 p LEFT JOIN live2 l ON l.fp = p.fp GROUP BY 1, 2, 3),
chosen2 AS (SELECT *, CASE WHEN live_bytes = 0 THEN 'delete' WHEN {pays} THEN 'rewrite' ELSE 'keep' END AS action FROM (SELECT *, {horizon} AS horizon_days, CAST(round({COLD.get} + live_bytes * {COLD.retrieval} + live_bytes * {COLD.put} / {SMALL} + {fee}) AS BIGINT) AS rewrite_units FROM state2))
""" + last, ",")


def collected(spark, sf, strategy):
    store = two_runs(spark, sf)
    gc_run(store, GC_DAY, strategy, SMALL, COLD, EVERY)
    return store


@query("store_gc_decisions", gc_sql("SELECT system_id, shard, ordinal, live_bytes, dead_bytes, horizon_days, rewrite_units, action FROM chosen2"))
def _(spark, sf):
    return collected(spark, sf, "expiry_aware").read("decisions").select("system_id", "shard", "ordinal", "live_bytes", "dead_bytes", "horizon_days", "rewrite_units", "action")


@query("store_after_gc", gc_sql("SELECT p.fp, p.system_id, CAST(coalesce(l.refs, 0) AS BIGINT) AS refs, c.action = 'rewrite' AS moved FROM placed2 p JOIN chosen2 c ON c.system_id = p.system_id AND c.shard = p.shard AND c.ordinal = p.ordinal LEFT JOIN live2 l ON l.fp = p.fp WHERE c.action = 'keep' OR c.action = 'rewrite' AND l.fp IS NOT NULL", "live_below_99"))
def _(spark, sf):
    """The index after gc: what stays, dead blocks of kept containers included, and what moved."""
    return index_of(collected(spark, sf, "live_below_99")).select(hexed("fp").alias("fp"), "system_id", "refs", F.col("shard").startswith("v3-").alias("moved"))


@query("store_restored_after_gc", f"SELECT CAST(doc_id AS VARCHAR) AS file_id, sha256(text) AS digest FROM documents LEFT JOIN labels USING (doc_id) WHERE length(text) > 0 AND coalesce(DATE '2000-01-01' + CAST(doc_id % 365 AS INTEGER) + CASE quality WHEN 1 THEN 1825 WHEN 0 THEN 30 END, DATE '9999-01-01') > DATE '{GC_DAY}'")
def _(spark, sf):
    """The bytes of all files that remain, read from container objects after gc has moved some and deleted the old ones."""
    objects = scratch(spark, "objects")
    store = two_runs(spark, sf, payloads=payloads(spark, sf), objects=objects)
    gc_run(store, GC_DAY, "live_below_75", SMALL, COLD, EVERY, objects)
    return digests(restore_bytes(store, objects))


def payloads(spark, sf):
    return X.build_raw_recipes(X.doc_pieces(spark, sf).withColumn("kept", F.col("payload"))).groupBy("fp").agg(F.min("kept").alias("payload"))


def digests(blocks):
    files = blocks.groupBy("file_id").agg(F.array_sort(F.collect_list(F.struct("block_no", "payload"))).alias("b"))
    return files.select("file_id", F.sha2(F.aggregate("b.payload", F.lit(b""), lambda a, x: F.concat(a, x)), 256).alias("digest"))


@query("restore_bytes_roundtrip", "SELECT CAST(doc_id AS VARCHAR) AS file_id, sha256(text) AS digest FROM documents WHERE length(text) > 0")
def _(spark, sf):
    """The bytes of every file, read as ranges of the containers that a dedup run wrote."""
    store, objects = MetaStore(spark, scratch(spark, "store")), scratch(spark, "objects")
    dedup_run(store, *inputs(spark, sf), SECOND, DOC_CAPACITY, payloads=payloads(spark, sf), objects=objects)
    return digests(restore_bytes(store, objects))
