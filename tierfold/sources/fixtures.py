"""The experiments' inputs on the given tables: DataFrames, and beside each the same rows as SQL for oracles.

Draws are hashes of fixed keys, so that every engine makes the same ones.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tierfold.functions.chunking import chunk_delimited, chunk_fixed, fingerprint
from tierfold.operators.dedup import build_raw_recipes

PIECE = 256
AS_OF = "1999-12-31"
TRACE_CAPACITY, DOC_CAPACITY = 65536, 16384
RARE_PICO, SPORADIC_PICO = 2740, 2739726027  # reads a day: 0.001 / 365 and 1 / 365, in 10^-12


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def draw(text: Column) -> Column:
    """A whole number of 32 bits by the text's SHA-256."""
    return F.conv(F.substring(F.sha2(text, 256), 1, 8), 16, 10).cast("bigint")


def draw_sql(text: str) -> str:
    return f"CAST(('0x' || substr(sha256({text}), 1, 8)) AS BIGINT)"


def with_ctes(*parts: str) -> str:
    """WITH of named CTEs and those they need, then the last part as the query."""
    names: list[str] = []

    def add(name: str) -> None:
        for n in CTES[name][0]:
            add(n)
        if name not in names:
            names.append(name)

    for p in parts[:-1]:
        add(p)
    return "WITH " + ",\n".join(f"{n} AS ({CTES[n][1]})" for n in names) + "\n" + parts[-1]


def pieces_sql(columns: str, source: str, text: str) -> str:
    return f"SELECT {columns}, CAST(i AS INTEGER) AS block_no, substr({text}, i * {PIECE} + 1, {PIECE}) AS payload FROM (SELECT *, unnest(range(0, CAST(ceil(length({text}) / {PIECE}.0) AS BIGINT))) AS i FROM {source})"


def packed_sql(source: str, capacity: int, shard: str = "'all'", keys: str = "system_id") -> str:
    return f"""SELECT * EXCLUDE (start), start - min(start) OVER (PARTITION BY {keys}, shard, ordinal) AS off FROM (SELECT *, CAST(start // {capacity} AS BIGINT) AS ordinal FROM (
      SELECT *, CAST(coalesce(sum(n_bytes) OVER (PARTITION BY {keys}, shard ORDER BY reg_seq, file_id, block_no ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS start FROM (SELECT *, {shard} AS shard FROM {source})))"""


OWNER = "row_number() OVER (PARTITION BY fp ORDER BY reg_seq, file_id, block_no) = 1"
CTES: dict[str, tuple[list[str], str]] = {
    "pieces": ([], pieces_sql("source AS system_id, CAST(doc_id AS VARCHAR) AS file_id, lang || '/' || doc_id AS path, doc_id AS reg_seq, doc_id", "documents", "text")),
    "raw": (["pieces"], f"""SELECT system_id, file_id, path, reg_seq, block_no, sha256(payload) AS fp, CAST(strlen(payload) AS BIGINT) AS n_bytes,
      DATE '2000-01-01' + CAST(reg_seq % 365 AS INTEGER) + CASE quality WHEN 1 THEN 1825 WHEN 0 THEN 30 END AS expires_on,
      CAST(CASE toxic WHEN 1 THEN {RARE_PICO} WHEN 0 THEN {SPORADIC_PICO} END AS BIGINT) AS reads_pico FROM pieces LEFT JOIN labels USING (doc_id)"""),
    "lines": ([], "SELECT source AS system_id, CAST(doc_id AS VARCHAR) AS file_id, doc_id AS reg_seq, CAST(i - 1 AS INTEGER) AS block_no, sha256(l[i]) AS fp, CAST(strlen(l[i]) AS BIGINT) AS n_bytes FROM (SELECT *, unnest(range(1, len(l) + 1)) AS i FROM (SELECT *, string_split(text, chr(10)) AS l FROM documents WHERE length(text) > 0))"),
    "manifest": (["raw"], f"""SELECT source AS system_id, CAST(doc_id AS VARCHAR) AS file_id, lang || '/' || doc_id AS path, doc_id AS reg_seq, coalesce(n, 0) AS declared_blocks,
      coalesce(n, 0) - CASE WHEN doc_id % 17 = 0 AND n > 0 THEN 1 ELSE 0 END AS arrived_blocks, DATE '2000-01-01' + CAST(doc_id % 365 AS INTEGER) AS registered_at,
      DATE '2000-01-01' + CAST(doc_id % 365 AS INTEGER) + CASE quality WHEN 1 THEN 1825 WHEN 0 THEN 30 END AS expires_on,
      CAST(CASE toxic WHEN 1 THEN {RARE_PICO} WHEN 0 THEN {SPORADIC_PICO} END AS BIGINT) AS reads_pico
      FROM documents LEFT JOIN labels USING (doc_id) LEFT JOIN (SELECT file_id, count(*) AS n FROM raw GROUP BY 1) r ON r.file_id = CAST(doc_id AS VARCHAR)"""),
    "seed": ([], "SELECT sha256(payload) AS fp, CAST(max(strlen(payload)) AS BIGINT) AS n_bytes, count(DISTINCT item_id) AS refs FROM (" + pieces_sql("item_id", "benchmark", "text") + ") GROUP BY 1"),
    "owners": (["raw"], f"SELECT * FROM raw QUALIFY {OWNER}"),
    "fresh": (["owners", "seed"], "SELECT * FROM owners WHERE fp NOT IN (SELECT fp FROM seed)"),
    "packed": (["owners"], packed_sql("owners", DOC_CAPACITY)),
    "resolved": (["raw", "packed"], "SELECT r.file_id, r.block_no, r.fp, r.n_bytes, p.system_id, p.shard, p.ordinal, p.off FROM raw r JOIN packed p USING (fp)"),
    "plan": (["resolved"], "SELECT *, CAST(coalesce(sum(n_bytes) OVER (PARTITION BY file_id ORDER BY block_no ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS file_offset FROM resolved"),
    "islands": (["resolved"], """SELECT *, CASE WHEN lag(system_id) OVER w = system_id AND lag(ordinal) OVER w = ordinal AND lag(off) OVER w + lag(n_bytes) OVER w = off THEN 0 ELSE 1 END AS new_request
      FROM resolved WINDOW w AS (PARTITION BY file_id ORDER BY block_no)"""),
    "requests": (["islands"], "SELECT file_id, CAST(sum(new_request) AS BIGINT) AS requests, count(*) AS blocks, count(DISTINCT (system_id, ordinal)) AS containers, CAST(sum(n_bytes) AS BIGINT) AS n_bytes FROM islands GROUP BY 1"),
    "trace": ([], """SELECT CAST(c_nationkey AS VARCHAR) AS system_id, c_nationkey || '|' || snap AS file_id, snap, (year(snap) - 1996) * 12 + month(snap) AS reg_seq, CAST(o_orderkey AS INTEGER) AS block_no, version,
      sha256(o_orderkey || '|' || version) AS fp, CAST(4096 + 512 * version AS BIGINT) AS n_bytes, snap + 365 AS expires_on
      FROM (SELECT c_nationkey, snap, o_orderkey, count(l_orderkey) AS version FROM orders JOIN customer ON o_custkey = c_custkey
        JOIN (SELECT last_day(CAST(m AS DATE)) AS snap FROM range(DATE '1996-01-01', DATE '2001-01-01', INTERVAL 1 MONTH) t(m)) s
          ON CAST(o_orderdate AS DATE) <= snap AND CAST(o_orderdate AS DATE) > snap - INTERVAL 12 MONTH
        LEFT JOIN lineitem ON l_orderkey = o_orderkey AND CAST(l_shipdate AS DATE) <= snap GROUP BY ALL)"""),
    "told": (["trace"], f"SELECT * FROM trace WHERE snap <= DATE '{AS_OF}'"),
    "stored": (["told"], packed_sql(f"(SELECT *, snap AS created_on FROM told QUALIFY {OWNER})", TRACE_CAPACITY)),
    "live": (["told"], f"SELECT fp, count(DISTINCT file_id) AS refs, max(expires_on) AS live_until FROM told WHERE expires_on > DATE '{AS_OF}' GROUP BY 1"),
    "liveness": (["stored", "live"], """SELECT system_id, shard, ordinal, CAST(count(live_until) AS BIGINT) AS live_blocks, CAST(coalesce(sum(n_bytes) FILTER (live_until IS NOT NULL), 0) AS BIGINT) AS live_bytes,
      CAST(coalesce(sum(n_bytes) FILTER (live_until IS NULL), 0) AS BIGINT) AS dead_bytes, max(live_until) AS max_expiry, max(created_on) AS created_on FROM stored LEFT JOIN live USING (fp) GROUP BY 1, 2, 3"""),
    "churn_blocks": ([], "SELECT p_brand AS file_id, CAST(row_number() OVER (PARTITION BY p_brand ORDER BY p_partkey) - 1 AS INTEGER) AS block_no, CAST(p_size * 1024 AS BIGINT) AS n_bytes FROM part"),
    "hinted": (["raw"], """SELECT fp, max(n_bytes) AS n_bytes, count(*) AS refs, CAST(coalesce(max(expires_on) - DATE '2000-06-30', 365) AS BIGINT) AS d, coalesce(CAST(sum(reads_pico) AS DOUBLE), 0) / 1e12 AS q
      FROM (SELECT fp, file_id, max(n_bytes) AS n_bytes, max(expires_on) AS expires_on, max(reads_pico) AS reads_pico FROM raw GROUP BY 1, 2) GROUP BY 1"""),
    "blocks": (["hinted"], "SELECT fp, n_bytes, refs, greatest(d, 0) AS days, q AS reads_day FROM hinted"),
}


def doc_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(F.col("source").alias("system_id"), F.col("doc_id").cast("string").alias("file_id"), F.concat_ws("/", "lang", F.col("doc_id").cast("string")).alias("path"), F.col("doc_id").alias("reg_seq"), "text")
    return chunk_fixed(docs, ["system_id", "file_id", "path", "reg_seq"], "text", PIECE)


def hints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(file_id, keep_days, reads_pico) from the labels."""
    keep = F.when(F.col("quality") == 1, 1825).when(F.col("quality") == 0, 30)
    rate = F.when(F.col("toxic") == 1, RARE_PICO).when(F.col("toxic") == 0, SPORADIC_PICO).cast("bigint")
    return table(spark, sf_dir, "labels").select(F.col("doc_id").cast("string").alias("file_id"), keep.alias("keep_days"), rate.alias("reads_pico"))


def registered(seq: str = "reg_seq") -> Column:
    return F.date_add(F.lit("2000-01-01").cast("date"), (F.col(seq) % 365).cast("int"))


def doc_recipes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """recipes of documents, with the hints of their files."""
    told = build_raw_recipes(doc_pieces(spark, sf_dir)).join(hints(spark, sf_dir), "file_id", "left")
    return told.withColumn("expires_on", F.date_add(registered(), F.col("keep_days"))).drop("keep_days")


def line_recipes(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(F.col("source").alias("system_id"), F.col("doc_id").cast("string").alias("file_id"), F.col("doc_id").alias("reg_seq"), "text")
    return build_raw_recipes(chunk_delimited(docs, ["system_id", "file_id", "reg_seq"], "text"))


def doc_manifest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row a document; every seventeenth lacks a block."""
    n = F.ceil(F.length("text") / PIECE).cast("bigint")
    docs = table(spark, sf_dir, "documents").select(F.col("source").alias("system_id"), F.col("doc_id").cast("string").alias("file_id"), F.concat_ws("/", "lang", F.col("doc_id").cast("string")).alias("path"), F.col("doc_id").alias("reg_seq"), n.alias("declared_blocks"))
    short = F.when((F.col("reg_seq") % 17 == 0) & (F.col("declared_blocks") > 0), 1).otherwise(0)
    out = docs.withColumn("arrived_blocks", F.col("declared_blocks") - short).withColumn("registered_at", registered()).join(hints(spark, sf_dir), "file_id", "left")
    return out.withColumn("expires_on", F.date_add("registered_at", F.col("keep_days"))).drop("keep_days")


def arrived_recipes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What has arrived of F1: without the last block of every seventeenth file."""
    raw, m = doc_recipes(spark, sf_dir), doc_manifest(spark, sf_dir).select("file_id", "arrived_blocks")
    return raw.join(m, "file_id").where("block_no < arrived_blocks").drop("arrived_blocks")


def seed_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """an index filled from the benchmark's pieces."""
    items = table(spark, sf_dir, "benchmark")
    pieces = chunk_fixed(items, ["item_id"], "text", PIECE)
    return pieces.groupBy(fingerprint("payload").alias("fp")).agg(F.max("n_bytes").alias("n_bytes"), F.count_distinct("item_id").alias("refs"))


def trace_bytes() -> Column:
    """Bytes of a trace's block by its version."""
    return (F.lit(4096) + 512 * F.col("version")).cast("bigint")


def snapshots(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(c_nationkey, o_orderkey, snap, version) of the traces, dealt by order: lines and orders meet before an order has a row for each month."""
    parts = max(4 * max(8, spark.sparkContext.defaultParallelism), int(spark.conf.get("spark.sql.shuffle.partitions")))
    orders = table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey")).select("c_nationkey", "o_orderkey", F.col("o_orderdate").cast("date").alias("placed"))
    months = F.expr("filter(transform(sequence(0, 12), k -> last_day(add_months(trunc(placed, 'MM'), k))), s -> placed > add_months(s, -12) AND s between date'1996-01-31' and date'2000-12-31')")
    lines = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), F.col("l_shipdate").cast("date").alias("ship")).repartition(parts, "o_orderkey")
    ships = lines.groupBy("o_orderkey").agg(F.collect_list("ship").alias("ships"))
    seen = orders.repartition(parts, "o_orderkey").join(ships, "o_orderkey", "left").select("c_nationkey", "o_orderkey", "ships", F.explode(months).alias("snap"))
    version = F.coalesce(F.expr("size(filter(ships, d -> d <= snap))"), F.lit(0))
    return seen.select("c_nationkey", "o_orderkey", "snap", F.greatest(version, F.lit(0)).alias("version"))


def trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """monthly snapshots of each nation's orders of the last twelve months; a block is an order and its lines shipped."""
    seen = snapshots(spark, sf_dir)
    return seen.select(
        F.col("c_nationkey").cast("string").alias("system_id"),
        F.concat_ws("|", F.col("c_nationkey").cast("string"), F.col("snap").cast("string")).alias("file_id"),
        "snap",
        ((F.year("snap") - 1996) * 12 + F.month("snap")).cast("bigint").alias("reg_seq"),
        F.col("o_orderkey").cast("int").alias("block_no"),
        "version",
        fingerprint(F.concat_ws("|", F.col("o_orderkey").cast("string"), F.col("version").cast("string"))).alias("fp"),
        trace_bytes().alias("n_bytes"),
        F.date_add("snap", 365).alias("expires_on"),
    )


def initial_load(spark: SparkSession, sf_dir: str, k: int = 1) -> DataFrame:
    """a block for each order, in files of 500 orders, no duplicates; with k, so many blocks for each."""
    keys = table(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("bigint").alias("key"))
    if k == 1:
        rows = keys.withColumn("sub", F.lit(0))
        fp = fingerprint(F.col("key").cast("string"))
    else:
        rows = keys.withColumn("sub", F.explode(F.sequence(F.lit(0), F.lit(k - 1))))
        fp = fingerprint(F.concat_ws("|", F.col("key").cast("string"), F.col("sub").cast("string")))
    number = F.expr("key div 500")
    return rows.select((number % 8).cast("string").alias("system_id"), F.concat(F.lit("init-"), number.cast("string")).alias("file_id"), number.alias("reg_seq"), ((F.col("key") % 500) * k + F.col("sub")).cast("int").alias("block_no"), fp.alias("fp"), F.lit(65536).cast("bigint").alias("n_bytes"))


def increment(spark: SparkSession, sf_dir: str, s: int, k: int = 1) -> DataFrame:
    """a third of the orders again, a tenth of their blocks fresh by a hash of step and key."""
    keys = table(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("bigint").alias("key")).where("key % 3 = 0")
    rows = keys.withColumn("sub", F.lit(0)) if k == 1 else keys.withColumn("sub", F.explode(F.sequence(F.lit(0), F.lit(k - 1))))
    name = F.col("key").cast("string") if k == 1 else F.concat_ws("|", F.col("key").cast("string"), F.col("sub").cast("string"))
    salted = F.concat(F.lit(f"inc{s}|"), name)
    fresh = draw(salted) % 10 == 9
    number = F.expr("key div 1500")
    return rows.select((number % 8).cast("string").alias("system_id"), F.concat(F.lit(f"inc{s}-"), number.cast("string")).alias("file_id"), (F.lit(s * 1_000_000) + number).cast("bigint").alias("reg_seq"), (F.expr("key % 1500 div 3") * k + F.col("sub")).cast("int").alias("block_no"), F.when(fresh, fingerprint(salted)).otherwise(fingerprint(name)).alias("fp"), F.lit(65536).cast("bigint").alias("n_bytes"), fresh.alias("fresh"))


INITIAL_SQL = "SELECT CAST((o_orderkey // 500) % 8 AS VARCHAR) AS system_id, 'init-' || (o_orderkey // 500) AS file_id, o_orderkey // 500 AS reg_seq, CAST(o_orderkey % 500 AS INTEGER) AS block_no, sha256(CAST(o_orderkey AS VARCHAR)) AS fp, 65536 AS n_bytes FROM orders"


def increment_sql(s: str) -> str:
    """s: a number, or a column of the query around it."""
    salted = f"'inc' || {s} || '|' || o_orderkey"
    return f"SELECT CAST((o_orderkey // 1500) % 8 AS VARCHAR) AS system_id, 'inc' || {s} || '-' || (o_orderkey // 1500) AS file_id, {s} * 1000000 + o_orderkey // 1500 AS reg_seq, CAST(o_orderkey % 1500 // 3 AS INTEGER) AS block_no, CASE WHEN {draw_sql(salted)} % 10 = 9 THEN sha256({salted}) ELSE sha256(CAST(o_orderkey AS VARCHAR)) END AS fp, 65536 AS n_bytes, {draw_sql(salted)} % 10 = 9 AS fresh FROM orders WHERE o_orderkey % 3 = 0"


def conversation_snapshots(spark: SparkSession, sf_dir: str) -> DataFrame:
    """for each turn of a conversation the turns up to it."""
    turns = table(spark, sf_dir, "conversations")
    later = turns.select(F.col("conv_id").alias("c2"), F.col("turn").alias("k"))
    both = turns.join(later, (F.col("conv_id") == F.col("c2")) & (F.col("turn") <= F.col("k")))
    return both.select(F.concat_ws("|", F.col("conv_id").cast("string"), F.col("k").cast("string")).alias("file_id"), F.col("turn").cast("int").alias("block_no"), fingerprint(F.concat_ws("|", F.col("conv_id").cast("string"), F.col("turn").cast("string"), "text")).alias("fp"), F.octet_length("text").cast("bigint").alias("n_bytes"))


def churn_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """files by brand, blocks in order of part."""
    from pyspark.sql import Window

    place = F.row_number().over(Window.partitionBy("p_brand").orderBy("p_partkey")) - 1
    return table(spark, sf_dir, "part").select(F.col("p_brand").alias("file_id"), place.cast("int").alias("block_no"), (F.col("p_size") * 1024).cast("bigint").alias("n_bytes"))


def churn(blocks: DataFrame, days: int, rate: int, context: int, salt: str = "") -> DataFrame:
    """(file_id, block_no, n_bytes, day, changed): whether a block changes on a day; runs of `context` blocks change together."""
    each = blocks.withColumn("ctx", F.expr(f"block_no div {context}")).withColumn("day", F.explode(F.sequence(F.lit(0), F.lit(days - 1))))
    hit = draw(F.concat_ws("|", F.lit(salt), "file_id", F.col("ctx").cast("string"), F.col("day").cast("string"))) % 100 < rate
    return each.withColumn("changed", hit).drop("ctx")


def churn_sql(days: int, rate: int, context: int, salt: str = "") -> str:
    hit = draw_sql(f"'{salt}|' || file_id || '|' || (block_no // {context}) || '|' || day")
    return f"SELECT *, {hit} % 100 < {rate} AS changed FROM (SELECT *, unnest(range(0, {days})) AS day FROM churn_blocks)"
