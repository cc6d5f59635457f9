"""Scans, sinks, relational operators and functions that users of the methods need."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tierfold.functions.chunking import bucket_of, hexed
from tierfold.operators import relational as R
from tierfold.operators.recipes import resolve_tree
from tierfold.pricing import BOOKS, price_book, sql_values
from tierfold.queries.registry import query
from tierfold.sources import fixtures as X
from tierfold.sources.fixtures import with_ctes
from tierfold.sources.scratch import once, scratch
from tierfold.sources.store import MetaStore
from tierfold.sql import register_sql


def over(name: str, oracle: str, build: Callable[[Callable[[str], DataFrame]], DataFrame]) -> None:
    """A query of one DataFrame expression over the given tables, beside the oracle's SQL."""

    @query(name, oracle)
    def _(spark, sf):
        return build(lambda table: X.table(spark, sf, table))


def by(key, *order):
    return Window.partitionBy(key).orderBy(*order)


def ordered(t):
    return t("orders").join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))


def nations(t, name):
    return t("nation").select(F.col("n_nationkey").alias(name), F.col("n_regionkey").alias(f"{name}_region"))


over("op_project", 'SELECT o_orderkey, o_custkey * 2 AS twice, CAST(trunc(o_totalprice * 100) AS BIGINT) AS cents FROM orders', lambda t: t("orders").select("o_orderkey", (F.col("o_custkey") * 2).alias("twice"), (F.col("o_totalprice") * 100).cast("bigint").alias("cents")))
over("op_filter", "SELECT p_partkey, p_brand FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#1', 'Brand#12') AND p_brand LIKE 'Brand%'", lambda t: t("part").where(F.col("p_size").between(5, 20) & F.col("p_brand").isin("Brand#1", "Brand#12") & F.col("p_brand").startswith("Brand")).select("p_partkey", "p_brand"))
over("op_nullsafe", 'SELECT count(*) AS n FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id WHERE l.toxic IS NOT DISTINCT FROM NULL', lambda t: t("documents").join(t("labels"), "doc_id", "left").where(F.col("toxic").eqNullSafe(F.lit(None))).agg(F.count(F.lit(1)).alias("n")))
over("op_join_inner", 'SELECT c_nationkey, count(*) AS orders FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_nationkey', lambda t: ordered(t).groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("orders")))
over("op_join_left", 'SELECT c_custkey, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey', lambda t: t("customer").join(t("orders"), F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("orders")))
over("op_join_full", 'SELECT coalesce(d.doc_id, l.doc_id) AS doc_id, d.doc_id IS NULL AS only_label, l.doc_id IS NULL AS only_doc FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id', lambda t: t("documents").select("doc_id", F.lit(1).alias("d")).join(t("labels").select("doc_id", F.lit(1).alias("l")), "doc_id", "full").select("doc_id", F.col("d").isNull().alias("only_label"), F.col("l").isNull().alias("only_doc")))
over("op_semi", 'SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)', lambda t: t("documents").join(t("labels"), "doc_id", "left_semi").select("doc_id"))
over("op_anti", 'SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)', lambda t: t("documents").join(t("labels"), "doc_id", "left_anti").select("doc_id"))
over("op_join_theta", 'SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey = b.n_regionkey', lambda t: nations(t, "a").join(nations(t, "b"), (F.col("a") < F.col("b")) & (F.col("a_region") == F.col("b_region"))).select("a", "b"))
over("op_lateral_explode", "SELECT doc_id, count(*) AS words FROM (SELECT doc_id, unnest(string_split(text, ' ')) AS w FROM documents) GROUP BY doc_id", lambda t: t("documents").select("doc_id", F.explode(F.split("text", " "))).groupBy("doc_id").agg(F.count(F.lit(1)).alias("words")))
over("op_distinct", 'SELECT source, count(DISTINCT lang) AS langs, count(DISTINCT text) AS texts FROM documents GROUP BY source', lambda t: t("documents").groupBy("source").agg(F.count_distinct("lang").alias("langs"), F.count_distinct("text").alias("texts")))
over("op_percentile", 'SELECT lang, quantile_cont(CAST(n_chars AS DOUBLE), 0.5) AS median FROM documents GROUP BY lang', lambda t: t("documents").groupBy("lang").agg(F.percentile("n_chars", 0.5).alias("median")))
over("op_grouping_sets", 'SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())', lambda t: t("documents").groupingSets([["lang"], ["source"], []], "lang", "source").agg(F.count(F.lit(1)).alias("n")))
over("op_rollup", 'SELECT lang, source, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)', lambda t: t("documents").rollup("lang", "source").agg(F.count(F.lit(1)).alias("n")))
over("op_cube", 'SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)', lambda t: t("documents").cube("lang", "source").agg(F.count(F.lit(1)).alias("n")))
over("op_pivot", "SELECT user_id, nullif(count(*) FILTER (event_type = 'view'), 0) AS views, nullif(count(*) FILTER (event_type = 'click'), 0) AS clicks FROM events GROUP BY 1", lambda t: t("events").groupBy("user_id").pivot("event_type", ["view", "click"]).agg(F.count(F.lit(1))).withColumnsRenamed({"view": "views", "click": "clicks"}))
over("op_unpivot", "SELECT doc_id, unnest(['quality', 'toxic']) AS kind, unnest([quality, toxic]) AS value FROM labels", lambda t: t("labels").unpivot("doc_id", ["quality", "toxic"], "kind", "value"))
over("op_min_by", 'SELECT lang, arg_min(doc_id, (n_chars, doc_id)) AS shortest, arg_max(doc_id, (n_chars, doc_id)) AS longest, bool_and(n_chars > 0) AS none_empty FROM documents GROUP BY lang', lambda t: t("documents").groupBy("lang").agg(F.min_by("doc_id", F.struct("n_chars", "doc_id")).alias("shortest"), F.max_by("doc_id", F.struct("n_chars", "doc_id")).alias("longest"), F.bool_and(F.col("n_chars") > 0).alias("none_empty")))
over("op_collect", "SELECT r_name, string_agg(n_name, ',' ORDER BY n_name) AS nations FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY r_name", lambda t: t("nation").join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("nations")))
over("op_rank", 'SELECT doc_id, rank() OVER w AS r, dense_rank() OVER w AS d, row_number() OVER (PARTITION BY lang ORDER BY n_chars, doc_id) AS n, ntile(4) OVER (PARTITION BY lang ORDER BY n_chars, doc_id) AS q FROM documents WINDOW w AS (PARTITION BY lang ORDER BY n_chars)', lambda t: t("documents").select("doc_id", F.rank().over(by("lang", "n_chars")).alias("r"), F.dense_rank().over(by("lang", "n_chars")).alias("d"), F.row_number().over(by("lang", "n_chars", "doc_id")).alias("n"), F.ntile(4).over(by("lang", "n_chars", "doc_id")).alias("q")))
over("op_lag", 'SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, first_value(event_id) OVER w AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)', lambda t: t("events").select("event_id", *(f("event_id").over(by("user_id", "ts", "event_id")).alias(n) for f, n in ((F.lag, "before"), (F.lead, "after"), (F.first, "first")))))
over("op_topk", 'SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 20', lambda t: t("documents").select("doc_id", "n_chars").orderBy(F.desc("n_chars"), "doc_id").limit(20))
over("op_topk_group", 'SELECT lang, doc_id FROM (SELECT lang, doc_id, row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS r FROM documents) WHERE r <= 3', lambda t: t("documents").withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n_chars"), "doc_id"))).where("r <= 3").select("lang", "doc_id"))
over("op_union", 'SELECT o_custkey AS k FROM orders UNION SELECT c_custkey FROM customer', lambda t: t("orders").select(F.col("o_custkey").alias("k")).union(t("customer").select("c_custkey")).distinct())
over("op_intersect", 'SELECT o_custkey AS k FROM orders INTERSECT SELECT c_custkey FROM customer WHERE c_nationkey < 5', lambda t: t("orders").select(F.col("o_custkey").alias("k")).intersect(t("customer").where("c_nationkey < 5").select("c_custkey")))
over("op_except_all", 'SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier', lambda t: t("customer").select(F.col("c_nationkey").alias("k")).exceptAll(t("supplier").select("s_nationkey")))
over("op_scalar_subquery", 'SELECT doc_id FROM documents WHERE n_chars > (SELECT avg(n_chars) FROM documents)', lambda t: t("documents").where(F.col("n_chars") > t("documents").agg(F.avg("n_chars")).scalar()).select("doc_id"))
over("op_exists", 'SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 100000)', lambda t: t("customer").where(t("orders").where((F.col("o_custkey") == F.col("c_custkey").outer()) & (F.col("o_totalprice") > 100000)).exists()).select("c_custkey"))
over("fn_string", "SELECT doc_id, substring(text, 3, 10) AS a, concat_ws('-', lang, source) AS b, lpad(CAST(doc_id AS VARCHAR), 8, '0') AS c, regexp_extract(text, '([a-z]+)', 1) AS d, upper(lang) AS e, md5(text) AS f FROM documents", lambda t: t("documents").select("doc_id", F.substring("text", 3, 10).alias("a"), F.concat_ws("-", "lang", "source").alias("b"), F.lpad(F.col("doc_id").cast("string"), 8, "0").alias("c"), F.regexp_extract("text", "([a-z]+)", 1).alias("d"), F.upper("lang").alias("e"), F.md5("text").alias("f")))
over("fn_date", "SELECT o_orderkey, CAST(o_orderdate AS DATE) + 30 AS later, CAST(DATE '2001-08-01' - CAST(o_orderdate AS DATE) AS INTEGER) AS age, last_day(CAST(o_orderdate AS DATE)) AS month_end FROM orders", lambda t: t("orders").select("o_orderkey", F.date_add(F.col("o_orderdate").cast("date"), 30).alias("later"), F.date_diff(F.lit("2001-08-01").cast("date"), F.col("o_orderdate").cast("date")).alias("age"), F.last_day(F.col("o_orderdate").cast("date")).alias("month_end")))
over("fn_math", 'SELECT p_partkey, p_size // 7 AS d, p_size % 7 AS m, greatest(p_size, 10) AS g, least(p_size, 10) AS l, CAST(ceil(p_size / 3) AS BIGINT) AS c, round(sqrt(p_size), 6) AS s FROM part', lambda t: t("part").select("p_partkey", F.expr("p_size div 7").alias("d"), F.pmod("p_size", F.lit(7)).alias("m"), F.greatest("p_size", F.lit(10)).alias("g"), F.least("p_size", F.lit(10)).alias("l"), F.ceil(F.col("p_size") / 3).cast("bigint").alias("c"), F.round(F.sqrt("p_size"), 6).alias("s")))
over("fn_array", 'SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS positive, len(list_filter(embedding, lambda x: x > 2)) > 0 AS large, len(embedding[1:16]) AS cut FROM embeddings', lambda t: t("embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.exists("embedding", lambda x: x > 2).alias("large"), F.size(F.slice("embedding", 1, 16)).alias("cut")))
over("fn_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k, CAST(json_extract(props, '$.k') AS INTEGER) + 1 AS k1 FROM events", lambda t: t("events").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k"), (F.from_json("props", "k int")["k"] + 1).alias("k1")))
over("fn_cond", "SELECT doc_id, CASE WHEN quality = 1 THEN 'good' ELSE 'bad' END AS q, coalesce(nullif(toxic, 0), -1) AS t, round(CAST(1 AS DOUBLE) / nullif(toxic, 0), 3) AS d FROM labels", lambda t: t("labels").select("doc_id", F.when(F.col("quality") == 1, "good").otherwise("bad").alias("q"), F.coalesce(F.nullif("toxic", F.lit(0)), F.lit(-1)).alias("t"), F.round(F.try_divide(F.lit(1.0), "toxic"), 3).alias("d")))


@query("fn_map", "SELECT o_custkey, nullif(count(*) FILTER (o_orderstatus = 'F'), 0) AS filled, nullif(count(*) FILTER (o_orderstatus = 'O'), 0) AS open, count(DISTINCT o_orderstatus) AS types FROM orders GROUP BY 1")
def _(spark, sf):
    """Each customer's orders by status, as a map."""
    counts = X.table(spark, sf, "orders").groupBy("o_custkey", "o_orderstatus").agg(F.count(F.lit(1)).alias("n"))
    maps = counts.groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m"))
    return maps.select("o_custkey", F.element_at("m", "F").alias("filled"), F.element_at("m", "O").alias("open"), F.size(F.map_keys("m")).cast("bigint").alias("types"))


@query("fn_sql_placement", "SELECT p_partkey, CAST(round(n * {put} / 16000000) AS BIGINT) + CAST(round(n * 365 * {byte_day} + 365 * CAST(0.01 AS DOUBLE) * ({get} * CAST(1 AS DOUBLE) + n * ({retrieval} + {egress}))) AS BIGINT) AS units FROM (SELECT p_partkey, CAST(p_size AS BIGINT) * 1024 AS n FROM part)".format(**vars(BOOKS["A"]["cold"])))
def _(spark, sf):
    register_sql(spark)
    return spark.sql(f"SELECT p_partkey, placement_units(CAST(p_size AS BIGINT) * 1024, 365L, 0.01D, 16000000L, byte_day, put, get, retrieval, egress) AS units FROM parquet.`{sf}/part.parquet` CROSS JOIN price_book WHERE provider = 'A' AND storage_type = 'cold'")


@query("op_join_broadcast", "SELECT s_suppkey, n_name, r_name FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def _(spark, sf):
    """Nations and regions are 25 and 5 rows at any scale."""
    site = X.table(spark, sf, "nation").join(F.broadcast(X.table(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return X.table(spark, sf, "supplier").join(F.broadcast(site), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name", "r_name")


@query("op_cross_grid", "SELECT * FROM (SELECT DISTINCT o_orderstatus AS status FROM orders), (SELECT DISTINCT o_orderpriority AS priority FROM orders), (SELECT DISTINCT CAST(o_orderdate AS DATE) - CAST(date_trunc('month', o_orderdate) AS DATE) AS day FROM orders)")
def _(spark, sf):
    """Every status with every priority and day of a month (from 0): a few values at any scale."""
    axis = lambda c: X.table(spark, sf, "orders").select(c).distinct()
    day = (F.dayofmonth("o_orderdate") - 1).cast("bigint").alias("day")
    return axis(F.col("o_orderstatus").alias("status")).crossJoin(axis(F.col("o_orderpriority").alias("priority"))).crossJoin(axis(day))


@query("op_range_join", with_ctes("plan", "SELECT p.file_id, p.block_no, k AS byte FROM plan p JOIN (SELECT CAST(doc_id AS VARCHAR) AS file_id, unnest([100, 1000, 5000]) AS k FROM documents) r ON r.file_id = p.file_id AND k >= file_offset AND k < file_offset + n_bytes"))
def _(spark, sf):
    from tierfold.queries.restores import plan

    wanted = X.table(spark, sf, "documents").select(F.col("doc_id").cast("string").alias("file_id"), F.explode(F.array(F.lit(100), F.lit(1000), F.lit(5000))).alias("byte"))
    ranges = plan(spark, sf).select("file_id", "block_no", "file_offset", (F.col("file_offset") + F.col("n_bytes")).alias("file_end"))
    return R.range_join(wanted, "byte", ranges, "file_offset", "file_end", 1024, ["file_id"]).select("file_id", "block_no", "byte")


@query("op_asof_join", "SELECT v.event_id, max(c.ts) AS last_click FROM events v LEFT JOIN events c ON v.user_id = c.user_id AND c.event_type = 'click' AND c.ts <= v.ts WHERE v.event_type = 'view' GROUP BY 1")
def _(spark, sf):
    e = X.table(spark, sf, "events")
    views, clicks = e.where("event_type = 'view'").select("event_id", "user_id", "ts"), e.where("event_type = 'click'").select("user_id", "ts", F.col("ts").alias("last_click"))
    return R.as_of_join(views, "ts", clicks, "ts", ["user_id"], ["last_click"]).select("event_id", "last_click")


@query("op_interval_join", with_ctes("told", "SELECT system_id, epoch, CAST(sum(greatest(CAST(least(expires_on, epoch + 90) - greatest(snap, epoch) AS INTEGER), 0)) AS BIGINT) AS file_days FROM (SELECT DISTINCT system_id, file_id, snap, expires_on FROM told) f, (SELECT CAST(e AS DATE) AS epoch FROM range(DATE '1996-01-01', DATE '2000-01-01', INTERVAL 90 DAY) t(e)) WHERE snap < epoch + 90 AND expires_on > epoch GROUP BY 1, 2"))
def _(spark, sf):
    """Days that files live in each period of 90 days: a file goes to the periods it touches."""
    start = F.lit("1996-01-01").cast("date")
    files = X.trace(spark, sf).where(F.col("snap") <= X.AS_OF).select("system_id", "file_id", "snap", "expires_on").distinct()
    first, last = F.floor(F.date_diff("snap", start) / 90), F.least(F.floor((F.date_diff("expires_on", start) - 1) / 90), F.lit(16))
    each = files.withColumn("k", F.explode(F.sequence(first, last))).withColumn("epoch", F.date_add(start, (F.col("k") * 90).cast("int")))
    days = R.overlap_days(F.col("snap"), F.col("expires_on"), F.col("epoch"), F.date_add("epoch", 90))
    return each.groupBy("system_id", "epoch").agg(F.sum(days).alias("file_days"))


@query("op_snapshot_diff", with_ctes("trace", "SELECT system_id, CAST(count(*) FILTER (b = 0 AND a = 1) AS BIGINT) AS added, CAST(count(*) FILTER (b = 1 AND a = 1) AS BIGINT) AS kept, CAST(count(*) FILTER (b = 1 AND a = 0) AS BIGINT) AS removed FROM (SELECT system_id, fp, max(CAST(snap = DATE '1999-11-30' AS INTEGER)) AS b, max(CAST(snap = DATE '1999-12-31' AS INTEGER)) AS a FROM trace GROUP BY 1, 2) WHERE a + b > 0 GROUP BY 1"))
def _(spark, sf):
    return R.snapshot_diff(X.trace(spark, sf), F.col("snap") == "1999-11-30", F.col("snap") == "1999-12-31")


@query("op_agg", with_ctes("raw", "SELECT fp, count(*) AS entries, count(DISTINCT file_id) AS refs FROM raw GROUP BY 1"))
def _(spark, sf):
    by_file = X.doc_recipes(spark, sf).groupBy("fp", "file_id").agg(F.count(F.lit(1)).alias("n"))
    return by_file.groupBy("fp").agg(F.sum("n").alias("entries"), F.count(F.lit(1)).alias("refs")).select(hexed("fp").alias("fp"), "entries", "refs")


@query("op_approx_distinct")
def _(spark, sf):
    """Distinct blocks by sketches of systems, merged."""
    sketches = X.doc_recipes(spark, sf).groupBy("system_id").agg(F.hll_sketch_agg(F.hex("fp")).alias("s"))
    return sketches.agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("estimate"))


@query("op_prefix_sum", with_ctes("raw", "SELECT file_id, block_no, CAST(sum(n_bytes) OVER (PARTITION BY file_id ORDER BY block_no) AS BIGINT) AS upto FROM raw"))
def _(spark, sf):
    w = Window.partitionBy("file_id").orderBy("block_no").rowsBetween(Window.unboundedPreceding, 0)
    return X.doc_recipes(spark, sf).select("file_id", "block_no", F.sum("n_bytes").over(w).alias("upto"))


@query("op_range_frame", "SELECT user_id, day, CAST(sum(n) OVER (PARTITION BY user_id ORDER BY day RANGE BETWEEN 6 PRECEDING AND CURRENT ROW) AS BIGINT) AS week FROM (SELECT user_id, CAST(CAST(ts AS DATE) - DATE '2024-01-01' AS INTEGER) AS day, count(*) AS n FROM events WHERE event_type = 'view' GROUP BY 1, 2)")
def _(spark, sf):
    days = X.table(spark, sf, "events").where("event_type = 'view'").groupBy("user_id", F.date_diff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).alias("day")).agg(F.count(F.lit(1)).alias("n"))
    return days.select("user_id", "day", F.sum("n").over(Window.partitionBy("user_id").orderBy("day").rangeBetween(-6, 0)).alias("week"))


@query("op_recursive_tree", with_ctes("raw", "SELECT file_id, count(*) AS leaves FROM raw GROUP BY 1"))
def _(spark, sf):
    """Leaves of each file's tree of segments, by a recursive query over its edges."""
    roots, segments = resolve_tree(X.doc_recipes(spark, sf).select("file_id", "block_no", "fp"), 8)
    up = roots.select(F.col("file_id").alias("parent"), F.concat_ws("/", "file_id", F.col("seg_no").cast("string")).alias("child"))
    down = roots.join(segments, "seg_fp").select(F.concat_ws("/", "file_id", F.col("seg_no").cast("string")).alias("parent"), F.concat_ws("/", "file_id", F.col("seg_no").cast("string"), F.col("pos").cast("string")).alias("child"))
    up.union(down).createOrReplaceTempView("tree_edges")
    roots.select("file_id").distinct().createOrReplaceTempView("tree_roots")
    limit = "spark.sql.cteRecursionRowLimit"  # a million rows by default; the depth is bounded by the query itself
    before = spark.conf.get(limit, None)
    spark.conf.set(limit, "-1")
    try:
        return once(spark.sql("WITH RECURSIVE walk(root, node, depth) AS (SELECT file_id, file_id, 0 FROM tree_roots UNION ALL SELECT root, child, depth + 1 FROM walk JOIN tree_edges ON node = parent WHERE depth < 2) SELECT root AS file_id, count(*) AS leaves FROM walk WHERE depth = 2 GROUP BY root"))
    finally:
        if before is None:
            spark.conf.unset(limit)
        else:
            spark.conf.set(limit, before)


@query("op_fp_sample", with_ctes("raw", "SELECT DISTINCT fp FROM raw WHERE CAST(('0x' || substr(fp, 1, 2)) AS INTEGER) < 16"))
def _(spark, sf):
    return R.fp_sample(X.doc_recipes(spark, sf), 16).select(hexed("fp").alias("fp")).distinct()


@query("scan_pruned", with_ctes("raw", "SELECT count(*) AS blocks FROM (SELECT DISTINCT fp FROM raw) WHERE CAST(('0x' || substr(fp, 1, 4)) AS INTEGER) % 16 = 3"))
def _(spark, sf):
    path = scratch(spark)
    X.doc_recipes(spark, sf).select("fp").distinct().withColumn("fp_bucket", bucket_of("fp", 16)).repartition("fp_bucket").write.partitionBy("fp_bucket").parquet(path)
    return spark.read.parquet(path).where("fp_bucket = 3").agg(F.count(F.lit(1)).alias("blocks"))


def _roundtrip(kind):
    @query(f"sink_roundtrip_{kind}", with_ctes("packed", "SELECT system_id, ordinal, count(*) AS blocks FROM packed GROUP BY 1, 2"))
    def _(spark, sf):
        from tierfold.queries.chunks import packed

        path = scratch(spark)
        rows = packed(spark, sf).groupBy("system_id", "ordinal").agg(F.count(F.lit(1)).alias("blocks"))
        rows.write.format(kind).option("header", True).save(path)
        return spark.read.format(kind).schema("system_id string, ordinal bigint, blocks bigint").option("header", True).load(path)


for _kind in ("json", "csv", "orc"):
    _roundtrip(_kind)


@query("sink_roundtrip_text", with_ctes("packed", "SELECT system_id || '|' || ordinal AS value FROM packed GROUP BY system_id, ordinal"))
def _(spark, sf):
    """Container names as lines of text."""
    from tierfold.queries.chunks import packed

    path = scratch(spark)
    packed(spark, sf).select(F.concat_ws("|", "system_id", F.col("ordinal").cast("string")).alias("value")).distinct().write.text(path)
    return spark.read.text(path)


@query("scan_binary_files", with_ctes("packed", "SELECT sha256(system_id || '|' || shard || '|' || ordinal) AS container_id, CAST(sum(n_bytes) AS BIGINT) AS n_bytes FROM packed GROUP BY system_id, shard, ordinal"))
def _(spark, sf):
    """Container objects as Spark lists them: names and lengths."""
    from tierfold.operators.containers import container_id
    from tierfold.queries.chunks import packed
    from tierfold.queries.stores import payloads
    from tierfold.sources.blocks import write_containers

    path = scratch(spark)
    placed = packed(spark, sf).withColumn("container_id", container_id(F.col("system_id"), "shard", F.col("ordinal").cast("string")))
    write_containers(placed, payloads(spark, sf), path)
    found = spark.read.format("binaryFile").option("pathGlobFilter", "*.container").load(path)
    return found.select(F.regexp_extract("path", r"([0-9a-f]+)\.container$", 1).alias("container_id"), F.col("length").alias("n_bytes"))


@query("sink_touched_buckets", with_ctes("raw", "SELECT CAST(('0x' || substr(fp, 1, 4)) AS INTEGER) % 16 AS fp_bucket, count(*) AS blocks, CAST(('0x' || substr(fp, 1, 4)) AS INTEGER) % 16 < 3 AS again FROM (SELECT DISTINCT fp FROM raw) GROUP BY ALL"))
def _(spark, sf):
    """An index by bucket of which three buckets are written anew; the others stay as they are."""
    path = scratch(spark)
    rows = X.doc_recipes(spark, sf).select("fp").distinct().withColumn("fp_bucket", bucket_of("fp", 16))
    put = lambda df, again: df.withColumn("again", F.lit(again)).repartition("fp_bucket").write.partitionBy("fp_bucket").mode("overwrite").option("partitionOverwriteMode", "dynamic").parquet(path)
    put(rows, False)
    put(rows.where("fp_bucket < 3"), True)
    return spark.read.parquet(path).groupBy("fp_bucket", "again").agg(F.count(F.lit(1)).alias("blocks"))


@query("scan_bucketed", with_ctes("raw", "SELECT count(DISTINCT fp) AS blocks FROM raw"))
def _(spark, sf):
    """Counting by the bucket column of a bucketed table moves nothing (a test looks at the plan)."""
    store = MetaStore(spark, scratch(spark, "store"))
    version = store.begin()
    store.write(version, "index", X.doc_recipes(spark, sf).select("fp").distinct(), "fp", 8)
    return store.read("index", version).groupBy("fp").count().agg(F.count(F.lit(1)).alias("blocks"))


@query("op_rank_share", "SELECT o_orderkey, round(percent_rank() OVER w, 9) AS percent_rank, round(cume_dist() OVER w, 9) AS cume_dist FROM orders JOIN customer ON o_custkey = c_custkey WINDOW w AS (PARTITION BY c_nationkey ORDER BY o_totalprice)")
def _(spark, sf):
    w = Window.partitionBy("c_nationkey").orderBy("o_totalprice")
    both = X.table(spark, sf, "orders").join(X.table(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    return both.select("o_orderkey", F.round(F.percent_rank().over(w), 9).alias("percent_rank"), F.round(F.cume_dist().over(w), 9).alias("cume_dist"))


@query("op_multiset", with_ctes("raw", "SELECT 'both' AS side, fp FROM (SELECT fp FROM raw WHERE reg_seq % 2 = 0 INTERSECT ALL SELECT fp FROM raw WHERE reg_seq % 2 = 1) UNION ALL SELECT 'left', fp FROM (SELECT fp FROM raw WHERE reg_seq % 2 = 0 EXCEPT ALL SELECT fp FROM raw WHERE reg_seq % 2 = 1)"))
def _(spark, sf):
    """Entries of even files that odd ones match, one for one, and those that are left."""
    rows = X.doc_recipes(spark, sf)
    even, odd = (rows.where(F.col("reg_seq") % 2 == k).select(hexed("fp").alias("fp")) for k in (0, 1))
    return even.intersectAll(odd).select(F.lit("both").alias("side"), "fp").union(even.exceptAll(odd).select(F.lit("left"), "fp"))


@query("op_sample_by")
def _(spark, sf):
    """A tenth of one source's entries and half of another's; sizes are tested against their shares."""
    return X.doc_recipes(spark, sf).sampleBy("system_id", {"src0": 0.1, "src1": 0.5}, 7).groupBy("system_id").agg(F.count(F.lit(1)).alias("entries"))


@query("fn_parse_url", "SELECT page_id, regexp_extract(url, '://([^/?#]*)', 1) AS host, nullif(regexp_extract(url, '[?]([^#]*)', 1), '') AS query FROM pages")
def _(spark, sf):
    return X.table(spark, sf, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("QUERY")).alias("query"))


@query("fn_zip", "SELECT vec_id, CAST(list_sum(list_transform(list_zip(embedding[1:4], embedding[5:8]), lambda p: CAST(floor(CAST(p[1] AS DOUBLE) * 1000) * floor(CAST(p[2] AS DOUBLE) * 1000) AS BIGINT))) AS BIGINT) AS dot, len(list_zip(embedding[1:4], [1, 2, 3, 4])) AS pairs FROM embeddings")
def _(spark, sf):
    """zip_with and arrays_zip over slices of a vector, in thousandths."""
    a, b = F.slice("embedding", 1, 4), F.slice("embedding", 5, 4)
    whole = lambda x: F.floor(x.cast("double") * 1000)
    dot = F.aggregate(F.zip_with(a, b, lambda x, y: (whole(x) * whole(y)).cast("bigint")), F.lit(0).cast("bigint"), lambda s, x: s + x)
    return X.table(spark, sf, "embeddings").select("vec_id", dot.alias("dot"), F.size(F.arrays_zip(a, F.array(*map(F.lit, range(1, 5))))).cast("bigint").alias("pairs"))


@query("fn_transform_values", "SELECT doc_id, quality * 10 AS quality, toxic * 10 AS toxic FROM labels")
def _(spark, sf):
    hints = F.transform_values(F.create_map(F.lit("quality"), F.col("quality"), F.lit("toxic"), F.col("toxic")), lambda k, v: v * 10)
    return X.table(spark, sf, "labels").select("doc_id", hints.alias("m")).select("doc_id", F.col("m.quality").alias("quality"), F.col("m.toxic").alias("toxic"))


@query("fn_schema_of_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def _(spark, sf):
    """Events' properties by the schema that an example shows."""
    rows = X.table(spark, sf, "events")
    shape = spark.range(1).select(F.schema_of_json(F.lit(rows.select("props").first()[0]))).first()[0]
    return rows.select("event_id", F.from_json("props", shape)["k"].alias("k"))


@query("gen_range", "SELECT CAST(o_orderkey % 64 AS BIGINT) AS bucket, count(*) AS blocks FROM orders GROUP BY 1")
def _(spark, sf):
    """A block for each order, dealt to buckets by number."""
    return X.table(spark, sf, "orders").groupBy((F.col("o_orderkey") % 64).cast("bigint").alias("bucket")).agg(F.count(F.lit(1)).alias("blocks"))
