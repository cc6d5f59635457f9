"""Chunking, fingerprints, persistent structures."""

from __future__ import annotations

from pyspark.sql import functions as F

from tierfold.functions.chunking import GEAR_A, GEAR_B, bucket_of, check_chunk_contract, chunk_content_defined, chunk_fixed, chunk_text_udtf, fingerprint, hexed
from tierfold.operators.containers import container_stats, file_stats, pack_containers
from tierfold.operators.dedup import first_appearance, plan_buckets, resolve_recipes
from tierfold.operators.measures import dedup_ratio
from tierfold.operators.recipes import attach_fingerprints, expand_tree, list_prefix, resolve_tree, strip_fingerprints, visible_files
from tierfold.queries.registry import query
from tierfold.sources import fixtures as X
from tierfold.sources.fixtures import with_ctes


def packed(spark, sf):
    return pack_containers(first_appearance(X.doc_recipes(spark, sf)), X.DOC_CAPACITY)


def addresses(spark, sf):
    return packed(spark, sf).select("fp", "system_id", "shard", "ordinal", "offset")


def resolved(spark, sf):
    return resolve_recipes(X.doc_recipes(spark, sf).select("file_id", "block_no", "fp", "n_bytes"), addresses(spark, sf))


@query("chunk_fixed_documents", with_ctes("raw", "SELECT file_id, block_no, fp, n_bytes FROM raw"))
def _(spark, sf):
    return X.doc_recipes(spark, sf).select("file_id", "block_no", hexed("fp").alias("fp"), "n_bytes")


@query("chunk_lines_documents", with_ctes("lines", "SELECT file_id, block_no, fp, n_bytes FROM lines"))
def _(spark, sf):
    return X.line_recipes(spark, sf).select("file_id", "block_no", hexed("fp").alias("fp"), "n_bytes")


# The rolling hash below 2^28 (cut bits 20 to 27) is a sum over the last 28 bytes; blocks are cut one after the other.
LAGS = [(k, f"h{2 * k} AS (SELECT doc_id, n, e, (h + (1 << {k}) * coalesce(lag(h, {k}) OVER (PARTITION BY doc_id ORDER BY e), 0)) % 268435456 AS h FROM h{k})") for k in (1, 2, 4, 8, 16)]
CONTENT_SQL = f"""WITH RECURSIVE b AS (SELECT doc_id, octet_length(encode(text)) AS n, regexp_extract_all(hex(encode(text)), '..') AS x FROM documents WHERE octet_length(encode(text)) > 0),
v AS (SELECT doc_id, n, e, CAST('0x' || x AS BIGINT) AS v FROM (SELECT doc_id, n, unnest(x) AS x, unnest(range(1, n + 1)) AS e FROM b)),
h1 AS (SELECT doc_id, n, e, (v * {GEAR_A % 2**28} + (v * v + 1) * {GEAR_B % 2**28}) % 268435456 AS h FROM v),
{", ".join(sql for _, sql in LAGS)},
h AS (SELECT doc_id, n, coalesce(list(e ORDER BY e) FILTER (h // 1048576 = 0), []) AS ends FROM h32 GROUP BY 1, 2),
cuts AS (SELECT doc_id, n, ends, CAST(0 AS BIGINT) AS a, CAST(0 AS BIGINT) AS e FROM h
  UNION ALL SELECT doc_id, n, ends, e, least(coalesce(list_filter(ends, lambda x: x >= e + 64)[1], n), e + 1024, n) FROM cuts WHERE e < n)
SELECT doc_id, CAST(row_number() OVER (PARTITION BY doc_id ORDER BY a) - 1 AS INTEGER) AS block_no, CAST(e - a AS BIGINT) AS n_bytes FROM cuts WHERE e > 0"""


@query("chunk_content_defined_documents", CONTENT_SQL)
def _(spark, sf):
    return chunk_content_defined(X.table(spark, sf, "documents"), ["doc_id"], "text").select("doc_id", "block_no", "n_bytes")


@query("content_defined_ratio")
def _(spark, sf):
    """How much of the documents content-defined and fixed blocks of the same mean size find twice."""
    docs = X.table(spark, sf, "documents")
    one = lambda name, blocks: dedup_ratio(blocks.select(F.lit(name).alias("chunker"), fingerprint("payload").alias("fp"), "n_bytes"), "chunker")
    return one("content", chunk_content_defined(docs, ["doc_id"], "text")).union(one("fixed", chunk_fixed(docs, ["doc_id"], "text", X.PIECE)))


@query("udtf_chunk", with_ctes("pieces", "SELECT file_id, block_no, payload FROM pieces"))
def _(spark, sf):
    chunk_text_udtf(spark)
    X.table(spark, sf, "documents").createOrReplaceTempView("udtf_documents")
    return spark.sql(f"SELECT CAST(doc_id AS STRING) AS file_id, c.block_no, c.payload FROM udtf_documents, LATERAL chunk_text(text, {X.PIECE}) c")


@query("fingerprint_sha256", "SELECT doc_id, sha256(text) AS fp FROM documents")
def _(spark, sf):
    return X.table(spark, sf, "documents").select("doc_id", hexed(fingerprint("text")).alias("fp"))


@query("chunk_contract", "SELECT region, count(DISTINCT s_nationkey) AS n_systems, count(DISTINCT (chunker, algo)) AS n_contracts, count(DISTINCT (chunker, algo)) = 1 AS ok FROM (SELECT r_name AS region, s_nationkey, CASE WHEN s_nationkey % 11 = 10 THEN 'lines' ELSE 'fixed' END AS chunker, 'sha256' AS algo FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey) GROUP BY 1")
def _(spark, sf):
    sites = X.table(spark, sf, "supplier").join(X.table(spark, sf, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(X.table(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    told = sites.select(F.col("r_name").alias("scope"), F.col("s_nationkey").alias("system_id"), F.when(F.col("s_nationkey") % 11 == 10, "lines").otherwise("fixed").alias("chunker"), F.lit("sha256").alias("algo"))
    return check_chunk_contract(told).withColumnRenamed("scope", "region")


@query("dup_files_exact", "SELECT sha256(text) AS fp, count(*) AS files, min(doc_id) AS first_doc FROM documents GROUP BY 1 HAVING count(*) > 1")
def _(spark, sf):
    whole = X.table(spark, sf, "documents").groupBy(fingerprint("text").alias("fp")).agg(F.count(F.lit(1)).alias("files"), F.min("doc_id").alias("first_doc"))
    return whole.where("files > 1").select(hexed("fp").alias("fp"), "files", "first_doc")


@query("raw_recipe_entries", with_ctes("raw", "SELECT system_id, file_id, path, reg_seq, block_no, fp, n_bytes, expires_on, reads_pico FROM raw"))
def _(spark, sf):
    return X.doc_recipes(spark, sf).select("system_id", "file_id", "path", "reg_seq", "block_no", hexed("fp").alias("fp"), "n_bytes", "expires_on", "reads_pico")


@query("index_bucket_histogram", with_ctes("raw", "SELECT CAST(('0x' || substr(fp, 1, 4)) AS INTEGER) % 64 AS fp_bucket, count(*) AS blocks FROM (SELECT DISTINCT fp FROM raw) GROUP BY 1"))
def _(spark, sf):
    return X.doc_recipes(spark, sf).select("fp").distinct().groupBy(bucket_of("fp", 64).alias("fp_bucket")).agg(F.count(F.lit(1)).alias("blocks"))


@query("bucket_plan", "SELECT *, CAST(pow(2, ceil(log2(greatest(1, ceil(n_rows * 72 / 536870912.0))))) AS BIGINT) AS n_buckets FROM (SELECT CAST(o_custkey % 100 AS BIGINT) AS shard, count(*) * 1000000 AS n_rows, 72 AS row_bytes, CAST(536870912 AS BIGINT) AS memory_bytes FROM orders GROUP BY 1)")
def _(spark, sf):
    """Buckets for an index of a million blocks an order, by shards of customers."""
    plan = F.udf(plan_buckets, "bigint")
    rows = X.table(spark, sf, "orders").groupBy((F.col("o_custkey") % 100).cast("bigint").alias("shard")).agg((F.count(F.lit(1)) * 1_000_000).alias("n_rows"))
    return rows.select("shard", "n_rows", F.lit(72).alias("row_bytes"), F.lit(1 << 29).cast("bigint").alias("memory_bytes")).withColumn("n_buckets", plan("n_rows", "row_bytes", "memory_bytes"))


@query("recipe_flat", with_ctes("resolved", "SELECT file_id, block_no, system_id, ordinal, off AS offset_bytes, n_bytes FROM resolved"))
def _(spark, sf):
    return strip_fingerprints(resolved(spark, sf)).select("file_id", "block_no", "system_id", "ordinal", F.col("offset").alias("offset_bytes"), "n_bytes")


@query("recipe_tree_segments", with_ctes("raw", "SELECT seg_fp, max(n) AS children, count(*) AS uses FROM (SELECT file_id, block_no // 8 AS seg_no, sha256(string_agg(fp, '' ORDER BY block_no)) AS seg_fp, count(*) AS n FROM raw GROUP BY 1, 2) GROUP BY 1"))
def _(spark, sf):
    roots, segments = resolve_tree(X.doc_recipes(spark, sf).select("file_id", "block_no", "fp"), 8)
    children = segments.groupBy("seg_fp").agg(F.count(F.lit(1)).alias("children"))
    return roots.groupBy("seg_fp").agg(F.count(F.lit(1)).alias("uses")).join(children, "seg_fp").select("seg_fp", "children", "uses")


@query("recipe_tree_saving", with_ctes("raw", f"SELECT flat, stored, roots, round(1 - (stored + roots) / flat, 6) AS saving FROM (SELECT (SELECT count(*) FROM raw) AS flat, count(*) AS roots, CAST((SELECT sum(n) FROM (SELECT seg_fp, max(n) AS n FROM (SELECT block_no // 8 AS seg_no, sha256(string_agg(fp, '' ORDER BY block_no)) AS seg_fp, count(*) AS n FROM raw GROUP BY file_id, 1) GROUP BY 1)) AS BIGINT) AS stored FROM (SELECT DISTINCT file_id, block_no // 8 FROM raw))"))
def _(spark, sf):
    roots, segments = resolve_tree(X.doc_recipes(spark, sf).select("file_id", "block_no", "fp"), 8)
    counts = roots.agg(F.count(F.lit(1)).alias("roots")).crossJoin(segments.agg(F.count(F.lit(1)).alias("stored"))).crossJoin(X.doc_recipes(spark, sf).agg(F.count(F.lit(1)).alias("flat")))
    return counts.select("flat", "stored", "roots", F.round(1 - (F.col("stored") + F.col("roots")) / F.col("flat"), 6).alias("saving"))


@query("recipe_tree_roundtrip", with_ctes("raw", "SELECT file_id, block_no, fp FROM raw"))
def _(spark, sf):
    roots, segments = resolve_tree(X.doc_recipes(spark, sf).select("file_id", "block_no", "fp"), 8)
    return expand_tree(roots, segments, 8).select("file_id", "block_no", hexed("fp").alias("fp"))


@query("recipe_with_fps", with_ctes("resolved", "SELECT file_id, block_no, fp FROM resolved"))
def _(spark, sf):
    bare = strip_fingerprints(resolved(spark, sf))
    return attach_fingerprints(bare, addresses(spark, sf)).select("file_id", "block_no", hexed("fp").alias("fp"))


@query("container_catalog", with_ctes("packed", "SELECT system_id, shard, ordinal, count(*) AS n_blocks, CAST(sum(n_bytes) AS BIGINT) AS used_bytes, arg_min(file_id, (reg_seq, file_id)) AS first_file, arg_max(file_id, (reg_seq, file_id)) AS last_file FROM packed GROUP BY 1, 2, 3"))
def _(spark, sf):
    return container_stats(packed(spark, sf))


@query("file_catalog", with_ctes("raw", "SELECT system_id, file_id, count(*) AS entries, count(DISTINCT fp) AS unique_blocks, CAST(sum(n_bytes) AS BIGINT) AS n_bytes FROM raw GROUP BY 1, 2"))
def _(spark, sf):
    return file_stats(X.doc_recipes(spark, sf))


@query("files_by_prefix", with_ctes("manifest", "SELECT file_id, system_id || '/' || path AS object_key FROM manifest WHERE starts_with(system_id || '/' || path, 'src1/en/')"))
def _(spark, sf):
    return list_prefix(X.doc_manifest(spark, sf), "src1/en/").select("file_id", "object_key")


@query("files_visible", with_ctes("manifest", "SELECT system_id, file_id FROM manifest WHERE system_id IN ('src3', 'src13')"))
def _(spark, sf):
    acl = spark.createDataFrame([("ops", "src3"), ("ops", "src13"), ("dev", "src5")], "principal string, system_id string")
    return visible_files(X.doc_manifest(spark, sf), acl, "ops").select("system_id", "file_id")
