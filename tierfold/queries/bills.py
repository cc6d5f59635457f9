"""Baselines and cost measures."""

from __future__ import annotations

import time

from pyspark.sql import functions as F

from tierfold.functions.chunking import hexed
from tierfold.operators import baselines as B
from tierfold.operators import measures as M
from tierfold.operators.dedup import collapse
from tierfold.plans.dedup_run import plan_dedup
from tierfold.plans.lifecycle import dedup_run
from tierfold.pricing import BOOKS, UNITS_PER_USD, dollars, price_book, sql_values
from tierfold.queries.registry import query
from tierfold.sources import fixtures as X
from tierfold.sources.fixtures import DOC_CAPACITY, with_ctes
from tierfold.sources.scratch import scratch
from tierfold.sources.store import MetaStore
from tierfold.streaming.arrivals import inline_dedup, run_to_files

USD = f"{float(UNITS_PER_USD)!r}"
A = BOOKS["A"]


def _no_dedup(name, types):
    values = sql_values(None, types)

    @query(name, with_ctes("raw", f"SELECT system_id, provider, storage_type, n_bytes, CAST(n_bytes AS HUGEINT) * 30 * byte_day AS units FROM (SELECT system_id, CAST(sum(n_bytes) AS BIGINT) AS n_bytes FROM raw GROUP BY 1), {values}"))
    def _(spark, sf):
        return B.monthly_bill(F.col("n_bytes"), price_book(spark, types=types), X.doc_recipes(spark, sf), "system_id")


_no_dedup("bill_no_dedup_hot", ("hot",))
_no_dedup("bill_no_dedup_cold", ("cold",))
_no_dedup("bill_block_storage", ("block",))


@query("w18_estimate", "SELECT provider, storage_type, round(n * 1e6 * 30 * byte_day / " + USD + ", 2) AS usd_month FROM " + sql_values() + ", (SELECT CAST(sum(strlen(text)) AS DOUBLE) AS n FROM documents)")
def _(spark, sf):
    """A million times the documents kept for a month, without dedup."""
    n = X.table(spark, sf, "documents").agg(F.sum(F.octet_length("text")).cast("double").alias("n"))
    usd = F.round(F.col("n") * F.lit(1e6) * 30 * F.col("byte_day") / F.lit(float(UNITS_PER_USD)), 2)
    return n.crossJoin(F.broadcast(price_book(spark))).select("provider", "storage_type", usd.alias("usd_month"))


@query("online_index_cost", "SELECT CAST(b // 10 AS BIGINT) AS fingerprints, CAST(b * 20 // 10 AS BIGINT) AS index_bytes, CAST(b * 4 AS BIGINT) AS lookups, CAST(b * 4 // 2592000 AS BIGINT) AS reads_per_second, round(CAST(n AS DOUBLE) * CAST(4805 AS DOUBLE) / CAST(1e15 AS DOUBLE), 6) AS usd FROM (SELECT n, n // 8192 AS b FROM (SELECT CAST(sum(strlen(text)) AS HUGEINT) * 1000000 AS n FROM documents))")
def _(spark, sf):
    """A million times the documents saved weekly, blocks of 8 KiB, ten to one, 20 bytes a fingerprint; published prices of volumes and servers for a petabyte."""
    stored = X.table(spark, sf, "documents").agg((F.sum(F.octet_length("text")).cast("decimal(32,0)") * 1_000_000).alias("n_bytes"))
    return B.online_index_cost(stored, 8192, 10, 20, 4, 978, 3827)


@query("compute_cost_spot", "SELECT nation, hours, round(hours * 0.2, 6) AS on_demand, CASE WHEN cut THEN 0.0 ELSE round(hours * 0.2 * (1 - 0.9), 6) END AS spot FROM (SELECT n_nationkey AS nation, CAST(n_nationkey + 1 AS DOUBLE) / 2 AS hours, n_nationkey % 7 = 0 AS cut FROM nation)".replace("0.2", "CAST(0.2 AS DOUBLE)").replace("0.9)", "CAST(0.9 AS DOUBLE))").replace("ELSE round(hours * CAST(0.2 AS DOUBLE) * (1 - CAST(0.9 AS DOUBLE)), 6) END", "ELSE round(hours * CAST(0.2 AS DOUBLE) * (1 - CAST(0.9 AS DOUBLE)), 6) END").replace("THEN 0.0", "THEN CAST(0 AS DOUBLE)"))
def _(spark, sf):
    n = X.table(spark, sf, "nation").select(F.col("n_nationkey").alias("nation"), ((F.col("n_nationkey") + 1).cast("double") / 2).alias("hours"), (F.col("n_nationkey") % 7 == 0).alias("cut"))
    return n.select("nation", "hours", B.compute_cost(F.col("hours"), F.lit(0.2)).alias("on_demand"), B.compute_cost(F.col("hours"), F.lit(0.2), 0.9, F.col("cut")).alias("spot"))


@query("dedup_ratio", with_ctes("raw", "SELECT system_id, CAST(sum(n) AS BIGINT) AS blocks, count(*) AS unique_blocks, CAST(sum(a) AS BIGINT) AS n_bytes, CAST(sum(o) AS BIGINT) AS unique_bytes, round(sum(a) / sum(o), 6) AS ratio FROM (SELECT system_id, fp, count(*) AS n, max(n_bytes) AS o, sum(n_bytes) AS a FROM raw GROUP BY 1, 2) GROUP BY 1"))
def _(spark, sf):
    return M.dedup_ratio(X.doc_recipes(spark, sf), "system_id")


@query("blocks_all_vs_unique", with_ctes("trace", "SELECT system_id, count(*) AS blocks, count(DISTINCT fp) AS unique_blocks FROM trace GROUP BY 1"))
def _(spark, sf):
    return M.dedup_ratio(X.trace(spark, sf), "system_id").select("system_id", "blocks", "unique_blocks")


@query("bytes_eliminated", with_ctes("raw", "fresh", f"SELECT a - n AS n_bytes, round((a - n) * 30 * {A['hot'].byte_day} / {USD}, 6) AS usd_month FROM (SELECT CAST((SELECT sum(n_bytes) FROM raw) AS BIGINT) AS a, CAST((SELECT sum(n_bytes) FROM fresh) AS BIGINT) AS n)"))
def _(spark, sf):
    plan = plan_dedup(X.doc_manifest(spark, sf), X.doc_recipes(spark, sf), X.seed_index(spark, sf), DOC_CAPACITY)
    both = plan.recipe.agg(F.sum("n_bytes").alias("a")).crossJoin(plan.new.agg(F.sum("n_bytes").alias("n")))
    left = F.col("a") - F.col("n")
    return both.select(left.alias("n_bytes"), dollars(left * 30 * A["hot"].byte_day).alias("usd_month"))


def _book_ratios_sql():
    pair = f"(SELECT * FROM {sql_values(None, ('hot',))}) h JOIN (SELECT * FROM {sql_values(None, ('cold',))}) c USING (provider)"
    bill = lambda t: ", ".join([f"b * 30 * {t}.byte_day AS {t}_storage", f"n * {t}.put AS {t}_put", f"n * {t}.get AS {t}_get", f"b * {t}.retrieval AS {t}_retrieval", f"n * {t}.get + b * ({t}.retrieval + {t}.egress) AS {t}_read"])
    bills = f"SELECT source, provider, {bill('h')}, {bill('c')} FROM (SELECT source, CAST(count(*) AS DOUBLE) AS n, CAST(coalesce(sum(strlen(text)), 0) AS DOUBLE) AS b FROM documents GROUP BY 1), {pair}"
    return f"SELECT source, provider, round(h_storage / nullif(c_storage, 0), 6) AS storage, round(c_put / h_put, 6) AS put, round(c_get / h_get, 6) AS get, round(c_retrieval / c_get, 6) AS gets_retrieval, round(c_read / h_read, 6) AS read FROM ({bills})"


@query("price_book_ratios", _book_ratios_sql())
def _(spark, sf):
    """Hot and cold bills of each source's documents, one object a document: a month's storage (hot over cold), their upload, a
    request for each, and reading each whole (cold over hot); and how many requests cost as much as their bytes' retrieval."""
    hot, cold = price_book(spark, types=("hot",)).alias("h"), price_book(spark, types=("cold",)).alias("c")
    docs = X.table(spark, sf, "documents").groupBy("source").agg(F.count(F.lit(1)).cast("double").alias("n"), F.coalesce(F.sum(F.octet_length("text")), F.lit(0)).cast("double").alias("b"))
    both = docs.crossJoin(F.broadcast(hot.join(cold, "provider")))  # one row a provider
    n, b = F.col("n"), F.col("b")
    storage, put, get, retrieval, read = (
        lambda t: b * 30 * F.col(f"{t}.byte_day"),
        lambda t: n * F.col(f"{t}.put"),
        lambda t: n * F.col(f"{t}.get"),
        lambda t: b * F.col(f"{t}.retrieval"),
        lambda t: n * F.col(f"{t}.get") + b * (F.col(f"{t}.retrieval") + F.col(f"{t}.egress")),
    )
    over = lambda f, x, y: F.round(f(x) / F.nullif(f(y), F.lit(0.0)), 6)
    return both.select("source", "provider", over(storage, "h", "c").alias("storage"), over(put, "c", "h").alias("put"), over(get, "c", "h").alias("get"), F.round(retrieval("c") / get("c"), 6).alias("gets_retrieval"), over(read, "c", "h").alias("read"))


def _hints_bill(spark, sf, **how):
    from tierfold.queries.places import choice, costs

    return choice(costs(spark, sf, **how))


def _costs_sql():
    from tierfold.queries.places import CHOICE, costs_sql

    return f"SELECT *, {CHOICE} FROM ({costs_sql()})"


@query("saving_vs_single", with_ctes("blocks", f"SELECT round(1 - t / h, 6) AS vs_hot, round(1 - t / c, 6) AS vs_cold FROM (SELECT CAST(sum(least(hot_units, cold_units)) AS DOUBLE) AS t, CAST(sum(hot_units) AS DOUBLE) AS h, CAST(sum(cold_units) AS DOUBLE) AS c FROM ({_costs_sql()}))"))
def _(spark, sf):
    total = lambda c: F.sum(c.cast("decimal(38,0)")).cast("double")
    sums = _hints_bill(spark, sf).agg(total(F.least("hot_units", "cold_units")).alias("t"), total(F.col("hot_units")).alias("h"), total(F.col("cold_units")).alias("c"))
    return sums.select(F.round(1 - F.col("t") / F.col("h"), 6).alias("vs_hot"), F.round(1 - F.col("t") / F.col("c"), 6).alias("vs_cold"))


@query("upload_days", with_ctes("fresh", "SELECT system_id, round(CAST(sum(n_bytes) AS DOUBLE) * 8 / 1000000 / 86400, 6) AS days FROM fresh GROUP BY 1"))
def _(spark, sf):
    plan = plan_dedup(X.doc_manifest(spark, sf), X.doc_recipes(spark, sf), X.seed_index(spark, sf), DOC_CAPACITY)
    return plan.new.groupBy("system_id").agg(M.upload_days(F.sum("n_bytes").cast("double"), 1_000_000).alias("days"))


@query("inline_dedup_equals_batch", with_ctes("raw", "SELECT fp, true AS in_batch, true AS in_stream FROM raw GROUP BY 1"))
def _(spark, sf):
    """Blocks that a batch run and a stream of the same recipes find: the same."""
    source = scratch(spark, "recipes")
    rows = X.doc_recipes(spark, sf).select("fp", "file_id", "reg_seq", "block_no", "system_id", "n_bytes")
    rows.write.parquet(source)
    batch = collapse(spark.read.parquet(source)).select("fp", F.lit(True).alias("in_batch"))
    found = inline_dedup(spark.readStream.schema(rows.schema).parquet(source).select("fp"))
    stream = run_to_files(found, scratch(spark, "found"), scratch(spark, "state")).withColumn("in_stream", F.lit(True))
    both = batch.join(stream, "fp", "full")
    return both.select(hexed("fp").alias("fp"), F.coalesce("in_batch", F.lit(False)).alias("in_batch"), F.coalesce("in_stream", F.lit(False)).alias("in_stream"))


def run_in_store(spark, sf):
    """(store, hours): a dedup run of the documents in a new store, and how long it took."""
    store, began = MetaStore(spark, scratch(spark, "store")), time.time()
    dedup_run(store, X.doc_manifest(spark, sf), X.doc_recipes(spark, sf), "2000-06-30", DOC_CAPACITY, prices={t: A[t] for t in ("cold", "hot")})
    return store, (time.time() - began) / 3600


@query("metadata_sizes")
def _(spark, sf):
    """Files and bytes of each dataset that a run of the documents publishes, as they are stored."""
    store, _ = run_in_store(spark, sf)
    rows = [(name, files, size, store.read(name).count()) for name, (files, size) in sorted(store.sizes().items())]
    return spark.createDataFrame(rows, "dataset string, files bigint, n_bytes bigint, n_rows bigint")


@query("metadata_requests")
def _(spark, sf):
    """Requests for metadata of a second run that adds nothing but recipes: files that it reads and writes, priced."""
    store, _ = run_in_store(spark, sf)
    before = store.sizes()
    more = X.doc_manifest(spark, sf).withColumn("file_id", F.concat("file_id", F.lit("+"))), X.doc_recipes(spark, sf).withColumn("file_id", F.concat("file_id", F.lit("+")))
    dedup_run(store, *more, "2000-07-01", DOC_CAPACITY, prices={t: A[t] for t in ("cold", "hot")})
    after = store.sizes()
    read = sum(before[n][0] for n in ("addresses", "hints", "files")) + sum(after[n][0] for n in ("admitted", "blocks", "known", "upload"))
    wrote = sum(files for n, (files, _) in after.items()) - sum(files for n, (files, _) in before.items() if n in ("addresses", "hints", "files", "resolved"))
    rows = [("get", read, read * A["hot"].get), ("put", wrote, wrote * A["hot"].put)]
    return spark.createDataFrame(rows, "kind string, n bigint, units bigint").select("kind", "n", dollars("units").alias("usd"))


# Fixed value: published price of a server for an hour.
SERVER_HOUR = 0.2


@query("compute_share")
def _(spark, sf):
    """Price of the servers for a run (one hour's price by its time), and its share of what the run's duplicates save in a month."""
    store, hours = run_in_store(spark, sf)
    sums = store.read("resolved").agg(F.sum("n_bytes")).first()[0], store.read("addresses").agg(F.sum("n_bytes")).first()[0]
    saved = (sums[0] - sums[1]) * 30 * A["hot"].byte_day / UNITS_PER_USD
    usd = hours * SERVER_HOUR
    return spark.createDataFrame([(hours, usd, saved, usd / saved if saved else None)], "hours double, compute_usd double, saved_usd_month double, share double")
