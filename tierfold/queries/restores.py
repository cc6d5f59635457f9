"""Restores (M48-M57)."""

from __future__ import annotations

from pyspark.sql import functions as F

from tierfold.functions.chunking import hexed
from tierfold.operators import restore
from tierfold.operators.dedup import resolve_recipes
from tierfold.pricing import dollars, price_book, sql_values
from tierfold.queries.chunks import addresses, resolved
from tierfold.queries.registry import query
from tierfold.sources import fixtures as X
from tierfold.sources.fixtures import with_ctes

FILE, LO, HI = "7", 300, 900


def plan(spark, sf):
    return restore.restore_plan(resolved(spark, sf))


def requests(spark, sf):
    return restore.coalesce_requests(resolved(spark, sf))


PLAN = "file_id, block_no, system_id, ordinal, off AS offset_bytes, n_bytes, file_offset"


def shown(df):
    return df.select("file_id", "block_no", "system_id", "ordinal", F.col("offset").alias("offset_bytes"), "n_bytes", "file_offset")


@query("restore_plan_full", with_ctes("plan", f"SELECT {PLAN} FROM plan"))
def _(spark, sf):
    return shown(plan(spark, sf))


@query("restore_plan_range", with_ctes("plan", f"SELECT {PLAN} FROM plan WHERE file_offset < {HI} AND file_offset + n_bytes > {LO}"))
def _(spark, sf):
    return shown(restore.restore_range(plan(spark, sf), LO, HI))


def local(spark, sf):
    """A system holds the blocks of its first ten files."""
    return X.doc_recipes(spark, sf).where("reg_seq < 200").select("fp").distinct()


LOCAL = "(SELECT fp FROM raw WHERE reg_seq < 200)"


@query("restore_assisted_download", with_ctes("raw", "plan", f"SELECT file_id, count(*) AS blocks, CAST(sum(n_bytes) AS BIGINT) AS n_bytes FROM plan WHERE fp NOT IN {LOCAL} GROUP BY 1"))
def _(spark, sf):
    return restore.restore_assisted(plan(spark, sf), local(spark, sf)).groupBy("file_id").agg(F.count(F.lit(1)).alias("blocks"), F.sum("n_bytes").alias("n_bytes"))


@query("restore_second_pass", with_ctes("raw", f"SELECT count(*) AS blocks FROM raw WHERE fp NOT IN {LOCAL} AND fp NOT IN (SELECT fp FROM raw WHERE reg_seq % 2 = 0)"))
def _(spark, sf):
    even = plan(spark, sf).where(F.col("file_id").cast("bigint") % 2 == 0)
    larger = restore.cache_downloads(local(spark, sf), restore.restore_assisted(even, local(spark, sf)))
    return restore.restore_assisted(plan(spark, sf), larger).agg(F.count(F.lit(1)).alias("blocks"))


@query("restore_requests_coalesced", with_ctes("requests", "SELECT file_id, requests, blocks, containers FROM requests"))
def _(spark, sf):
    return requests(spark, sf).select("file_id", "requests", "blocks", "containers")


@query("restore_requests_upper", with_ctes("resolved", "SELECT file_id, count(*) AS requests FROM resolved GROUP BY 1"))
def _(spark, sf):
    return resolved(spark, sf).groupBy("file_id").agg(F.count(F.lit(1)).alias("requests"))


@query("restore_fragmentation", with_ctes("requests", "SELECT file_id, requests * 1000 // blocks AS per_1000, containers FROM requests"))
def _(spark, sf):
    return restore.fragmentation(requests(spark, sf)).select("file_id", "per_1000", "containers")


COST = "SELECT file_id, provider, storage_type, unnest(['get', 'retrieval', 'egress']) AS component, unnest([requests * get, n_bytes * retrieval, n_bytes * egress]) AS units FROM requests, " + sql_values(["A"], ("hot", "cold"))


@query("restore_cost", with_ctes("requests", f"SELECT storage_type, component, CAST(sum(units) AS BIGINT) AS units FROM ({COST}) GROUP BY 1, 2"))
def _(spark, sf):
    cost = restore.restore_cost(requests(spark, sf), price_book(spark, ["A"], ("hot", "cold")))
    return cost.groupBy("storage_type", "component").agg(F.sum("units").alias("units"))


@query("restore_disaster_cost", with_ctes("manifest", "requests", f"SELECT system_id, storage_type, round(CAST(sum(units) AS DOUBLE) / 30000000000000000.0, 6) AS usd FROM ({COST}) JOIN manifest USING (file_id) GROUP BY 1, 2"))
def _(spark, sf):
    """What it costs a system that lost everything to read all its files back."""
    cost = restore.restore_cost(requests(spark, sf), price_book(spark, ["A"], ("hot", "cold")))
    owners = X.doc_manifest(spark, sf).select("file_id", "system_id")
    return cost.join(owners, "file_id").groupBy("system_id", "storage_type").agg(F.sum("units").alias("units")).select("system_id", "storage_type", dollars("units").alias("usd"))


@query("request_estimate_error", with_ctes("requests", "SELECT file_id, abs(blocks / 4.0 - requests) / requests AS e FROM requests").replace("abs(blocks / 4.0 - requests) / requests AS e", "round(abs(CAST(blocks AS DOUBLE) / 4 - requests) / requests, 6) AS error"))
def _(spark, sf):
    """The guess that a request fetches four blocks."""
    return restore.estimate_error(requests(spark, sf), F.col("blocks") / 4).select("file_id", "error")


@query("recipe_fingerprints_on_demand", with_ctes("resolved", "SELECT file_id, block_no, fp FROM resolved WHERE file_id = '7'"))
def _(spark, sf):
    return resolved(spark, sf).where(F.col("file_id") == FILE).select("file_id", "block_no", hexed("fp").alias("fp"))
