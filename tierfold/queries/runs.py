"""The dedup run step by step, its variants and the whole."""

from __future__ import annotations

from pyspark.sql import functions as F

from tierfold.functions.chunking import hexed
from tierfold.operators import upload
from tierfold.operators.baselines import lookup_each, sorted_index_join
from tierfold.operators.containers import container_stats, next_fit_count, pack_containers, pack_next_fit
from tierfold.operators.dedup import admit, collapse, due_runs, first_appearance, locality_hit_rate, merge_index, select_for_tiering, select_new_blocks
from tierfold.operators.recipes import strip_fingerprints
from tierfold.plans.dedup_run import plan_dedup
from tierfold.queries.chunks import packed, resolved
from tierfold.queries.registry import query
from tierfold.sources import fixtures as X
from tierfold.sources.fixtures import draw_sql, packed_sql, with_ctes


@query("admit_complete_recipes", with_ctes("manifest", "SELECT system_id, file_id, declared_blocks AS entries FROM manifest WHERE arrived_blocks = declared_blocks AND declared_blocks > 0"))
def _(spark, sf):
    full = admit(X.doc_manifest(spark, sf), X.arrived_recipes(spark, sf))
    return full.groupBy("system_id", "file_id").agg(F.count(F.lit(1)).alias("entries"))


def new_blocks(spark, sf):
    return select_new_blocks(collapse(X.doc_recipes(spark, sf)), X.seed_index(spark, sf))


NEW = "fp, owner_system, owner_file, owner_block_no, n_bytes, refs"
NEW_SQL = with_ctes("fresh", "SELECT fp, system_id AS owner_system, file_id AS owner_file, block_no AS owner_block_no, n_bytes, refs FROM fresh JOIN (SELECT fp, count(DISTINCT file_id) AS refs FROM raw GROUP BY 1) USING (fp)")


@query("dedup_new_blocks", NEW_SQL)
def _(spark, sf):
    return new_blocks(spark, sf).select(hexed("fp").alias("fp"), "owner.owner_system", F.col("owner.file_id").alias("owner_file"), F.col("owner.block_no").alias("owner_block_no"), "n_bytes", "refs")


@query("dedup_first_appearance", with_ctes("owners", "SELECT fp, system_id, file_id, block_no FROM owners"))
def _(spark, sf):
    return first_appearance(X.doc_recipes(spark, sf)).select(hexed("fp").alias("fp"), "system_id", "file_id", "block_no")


STATS_SQL = "SELECT system_id, shard, ordinal, count(*) AS n_blocks, CAST(sum(n_bytes) AS BIGINT) AS used_bytes, arg_min(file_id, (reg_seq, file_id)) AS first_file, arg_max(file_id, (reg_seq, file_id)) AS last_file FROM ({}) GROUP BY 1, 2, 3"


@query("pack_containers_fixed", with_ctes("owners", STATS_SQL.format(packed_sql("owners", X.DOC_CAPACITY))))
def _(spark, sf):
    return container_stats(packed(spark, sf))


@query("pack_containers_var", with_ctes("lines", STATS_SQL.format(packed_sql(f"(SELECT * FROM lines QUALIFY {X.OWNER})", X.DOC_CAPACITY, "file_id"))))
def _(spark, sf):
    return container_stats(pack_containers(first_appearance(X.line_recipes(spark, sf)), X.DOC_CAPACITY, "file"))


@query("pack_shared", with_ctes("owners", STATS_SQL.format(packed_sql("owners", X.DOC_CAPACITY, f"CAST({draw_sql('file_id')} % 4 AS VARCHAR)"))))
def _(spark, sf):
    return container_stats(pack_containers(first_appearance(X.doc_recipes(spark, sf)), X.DOC_CAPACITY, "shard", 4))


@query("pack_next_fit")
def _(spark, sf):
    return container_stats(pack_next_fit(first_appearance(X.doc_recipes(spark, sf)), X.DOC_CAPACITY, "shard", 4))


@query("next_fit_counts")
def _(spark, sf):
    return X.churn_blocks(spark, sf).groupBy("file_id").agg(next_fit_count(64 * 1024)("n_bytes").alias("containers"))


@query("dedup_resolved_recipes", with_ctes("resolved", "SELECT file_id, block_no, ordinal, off AS offset_bytes, n_bytes FROM resolved"))
def _(spark, sf):
    return strip_fingerprints(resolved(spark, sf)).select("file_id", "block_no", "ordinal", F.col("offset").alias("offset_bytes"), "n_bytes")


@query(
    "index_after_merge",
    with_ctes(
        "raw",
        "seed",
        """SELECT coalesce(i.fp, d.fp) AS fp, coalesce(i.refs, 0) + coalesce(d.refs, 0) AS refs, expires_on, reads_per_day_pico FROM seed i FULL JOIN
  (SELECT fp, count(*) AS refs, max(e) AS expires_on, CAST(sum(q) AS BIGINT) AS reads_per_day_pico FROM (SELECT fp, file_id, max(expires_on) AS e, max(reads_pico) AS q FROM raw GROUP BY 1, 2) GROUP BY 1) d ON i.fp = d.fp""",
    ),
)
def _(spark, sf):
    index = X.seed_index(spark, sf).select("fp", "refs", F.lit(None).cast("date").alias("expires_on"), F.lit(None).cast("bigint").alias("reads_pico"))
    delta = collapse(X.doc_recipes(spark, sf)).select("fp", "refs", "expires_on", "reads_pico")
    return merge_index(index, delta).select(hexed("fp").alias("fp"), "refs", "expires_on", F.col("reads_pico").alias("reads_per_day_pico"))


@query("upload_plan_rows", with_ctes("packed", "SELECT system_id, ordinal, row_number() OVER (PARTITION BY system_id, shard, ordinal ORDER BY off) - 1 AS slot, off AS offset_bytes, fp, n_bytes, file_id AS src_file_id, block_no AS src_block_no FROM packed"))
def _(spark, sf):
    return upload.upload_plan(packed(spark, sf)).select("system_id", "ordinal", F.col("slot").cast("bigint").alias("slot"), F.col("offset").alias("offset_bytes"), hexed("fp").alias("fp"), "n_bytes", "src_file_id", "src_block_no")


@query("upload_plan_nested", with_ctes("packed", "SELECT system_id, ordinal, string_agg(file_id || ':' || block_no || ':' || n_bytes, ',' ORDER BY off) AS blocks FROM packed GROUP BY 1, 2"))
def _(spark, sf):
    nested = upload.nested_plan(upload.upload_plan(packed(spark, sf)))
    shown = F.array_join(F.transform("blocks", lambda b: F.concat_ws(":", b["src_file_id"], b["src_block_no"].cast("string"), b["n_bytes"].cast("string"))), ",")
    return nested.select("system_id", "ordinal", shown.alias("blocks"))


def acks(spark, sf):
    """Four of five containers are acknowledged, by a hash of system and ordinal."""
    name = F.concat_ws("|", "system_id", F.col("ordinal").cast("string"))
    return packed(spark, sf).select(*upload.CONTAINER).distinct().where(X.draw(name) % 10 < 8)


MISSING = f"SELECT DISTINCT system_id, ordinal FROM packed WHERE {draw_sql("system_id || '|' || ordinal")} % 10 >= 8"


@query("uploads_missing", with_ctes("packed", MISSING))
def _(spark, sf):
    return upload.missing_uploads(upload.upload_plan(packed(spark, sf)), acks(spark, sf)).select("system_id", "ordinal")


@query("files_ready", with_ctes("resolved", "manifest", f"SELECT file_id, CASE WHEN file_id IN (SELECT file_id FROM resolved JOIN ({MISSING}) m ON m.system_id = resolved.system_id AND m.ordinal = resolved.ordinal) THEN 'planned' ELSE 'ready' END AS state FROM manifest"))
def _(spark, sf):
    missing = upload.missing_uploads(upload.upload_plan(packed(spark, sf)), acks(spark, sf))
    return upload.commit_uploads(X.doc_manifest(spark, sf), resolved(spark, sf), missing).select("file_id", "state")


@query("dedup_run_summary", with_ctes("raw", "fresh", "SELECT r.system_id, entries, unique_blocks, coalesce(new_blocks, 0) AS new_blocks, coalesce(new_bytes, 0) AS new_bytes FROM (SELECT system_id, count(*) AS entries, count(DISTINCT fp) AS unique_blocks FROM raw GROUP BY 1) r LEFT JOIN (SELECT system_id, count(*) AS new_blocks, CAST(sum(n_bytes) AS BIGINT) AS new_bytes FROM fresh GROUP BY 1) f USING (system_id)"))
def _(spark, sf):
    return plan_dedup(X.doc_manifest(spark, sf), X.doc_recipes(spark, sf), X.seed_index(spark, sf), X.DOC_CAPACITY).summary()


@query("dedup_scope_gain", with_ctes("raw", "SELECT (SELECT count(DISTINCT fp) FROM raw) AS global_blocks, (SELECT count(DISTINCT (system_id, fp)) FROM raw) AS system_blocks"))
def _(spark, sf):
    raw = X.doc_recipes(spark, sf)
    n = lambda scope, name: collapse(raw, scope).agg(F.count(F.lit(1)).alias(name))
    return n("global", "global_blocks").crossJoin(n("system", "system_blocks"))


@query("run_calendar", "SELECT CAST(unnest(generate_series(a, b, INTERVAL 14 DAY)) AS DATE) AS run_on FROM (SELECT min(CAST(o_orderdate AS DATE)) AS a, max(CAST(o_orderdate AS DATE)) AS b FROM orders)")
def _(spark, sf):
    """A run every fortnight of the days that orders were placed on."""
    placed = F.col("o_orderdate").cast("date")
    return due_runs(X.table(spark, sf, "orders").agg(F.min(placed).alias("first_day"), F.max(placed).alias("last_day")), 14)


@query("tiering_candidates", with_ctes("manifest", "SELECT file_id FROM manifest WHERE DATE '2000-12-01' - registered_at >= 90 AND (expires_on IS NULL OR expires_on > DATE '2000-12-01')"))
def _(spark, sf):
    return select_for_tiering(X.doc_manifest(spark, sf), "2000-12-01", 90).select("file_id")


@query("online_lookup_count", with_ctes("raw", "seed", "SELECT count(*) AS lookups, count(*) FILTER (fp IN (SELECT fp FROM seed)) AS hits FROM raw"))
def _(spark, sf):
    return lookup_each(X.doc_recipes(spark, sf), X.seed_index(spark, sf))


@query("sorted_index_new_blocks", with_ctes("fresh", "SELECT fp FROM fresh"))
def _(spark, sf):
    return sorted_index_join(X.doc_recipes(spark, sf), X.seed_index(spark, sf), 8).select(hexed("fp").alias("fp"))


@query("locality_hit_rate", with_ctes("resolved", "SELECT CAST(sum(CASE WHEN ordinal = o AND system_id = s THEN 1 ELSE 0 END) AS BIGINT) AS hits, count(*) AS entries FROM (SELECT *, lag(ordinal) OVER w AS o, lag(system_id) OVER w AS s FROM resolved WINDOW w AS (PARTITION BY file_id ORDER BY block_no))"))
def _(spark, sf):
    return locality_hit_rate(resolved(spark, sf))
