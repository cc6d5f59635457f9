"""Queries without an oracle: shares, errors, sizes, plans and measures of runs."""

import pytest
from pyspark.sql import functions as F

from tierfold.queries import QUERIES
from tierfold.sources import fixtures as X
from tierfold.sources.store import MetaStore


def test_sampled_shares(spark, sf):
    all_of = {r.system_id: r.n for r in X.doc_recipes(spark, sf).groupBy("system_id").agg(F.count(F.lit(1)).alias("n")).collect()}
    got = {r.system_id: r.entries for r in QUERIES["op_sample_by"](spark, sf).collect()}
    assert set(got) <= {"src0", "src1"}
    for system, share in (("src0", 0.1), ("src1", 0.5)):
        n = all_of[system]
        assert abs(got.get(system, 0) - share * n) <= 4 * (n * share * (1 - share)) ** 0.5 + 1


def test_approximate_counts(spark, sf):
    row = X.doc_recipes(spark, sf).agg(F.approx_count_distinct("fp", 0.02).alias("a"), F.count_distinct("fp").alias("n")).first()
    assert abs(row.a - row.n) <= 0.08 * row.n


def test_metadata_is_compressed(spark, sf, tmp_path):
    """Recipes take less room compressed, and columns with few values go by dictionary."""
    store = MetaStore(spark, str(tmp_path / "store"))
    version = store.begin()
    rows = X.doc_recipes(spark, sf).select("system_id", "file_id", "block_no", "n_bytes")
    for codec in ("zstd", "snappy", "uncompressed"):
        store.write(version, codec, rows.coalesce(1), codec=codec)
    sizes = {n: size for n, (_, size) in store.sizes(version).items()}
    assert sizes["zstd"] < sizes["snappy"] < sizes["uncompressed"] and sizes["zstd"] < 0.8 * sizes["uncompressed"]
    import pyarrow.parquet as pq

    file = next((tmp_path / "store").rglob("uncompressed/*.parquet"))
    column = next(c for c in (pq.ParquetFile(file).metadata.row_group(0).column(i) for i in range(4)) if c.path_in_schema == "system_id")
    assert any("DICTIONARY" in e for e in column.encodings)


def test_counting_by_the_bucket_column_moves_nothing(spark, tmp_path):
    store = MetaStore(spark, str(tmp_path / "store"))
    version = store.begin()
    store.write(version, "index", spark.range(1000).select(F.sha2(F.col("id").cast("string"), 256).alias("fp")), "fp", 8)
    plan = store.read("index", version).groupBy("fp").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan


def test_measures_of_a_run(spark, sf):
    sizes = {r.dataset: r for r in QUERIES["metadata_sizes"](spark, sf).collect()}
    raw = X.doc_recipes(spark, sf)
    assert sizes["resolved"].n_rows == raw.count() and sizes["addresses"].n_rows == raw.select("fp").distinct().count()
    assert all(r.files > 0 and r.n_bytes > 0 for r in sizes.values() if r.n_rows)
    requests = {r.kind: r for r in QUERIES["metadata_requests"](spark, sf).collect()}
    assert requests["get"].n > 0 and requests["put"].n > 0 and requests["put"].usd > 0
    share = QUERIES["compute_share"](spark, sf).first()
    assert share.hours > 0 and share.saved_usd_month > 0 and abs(share.share - share.compute_usd / share.saved_usd_month) < 1e-9


def test_sweeps_without_an_oracle(spark, sf):
    """Directions over workloads, policies and gc intervals."""
    summary = {(r.mode, r.strategy): r for r in QUERIES["w8_gc_noread_summary"](spark, sf).collect()}
    for mode in ("cold", "tiered"):
        mine = {s: r for (m, s), r in summary.items() if m == mode}
        assert mine["expiry_aware"].mean == min(r.mean for r in mine.values()) and mine["expiry_aware"].most < 1.05
        assert all(1 <= r.least <= r.mean <= r.most for r in mine.values())
    saving = {(r.read_scale, r.against): r for r in QUERIES["saving_sweep"](spark, sf).collect()}
    assert all(r.saving_least > -0.02 for r in saving.values())
    assert saving[0.001, "hot"].saving_mean > 0.5 and saving[10.0, "cold"].saving_mean > 0.5
    assert all(r.penalty_worst > -0.01 for r in QUERIES["penalty_R"](spark, sf).collect())


def test_tree_of_more_rows_than_the_limit(spark, sf):
    """The limit of recursive queries stands for others, not for this one."""
    limit = "spark.sql.cteRecursionRowLimit"
    spark.conf.set(limit, "100")
    try:
        rows = QUERIES["op_recursive_tree"](spark, sf).collect()
        assert spark.conf.get(limit) == "100"
    finally:
        spark.conf.unset(limit)
    assert sum(r.leaves for r in rows) == X.doc_recipes(spark, sf).count() > 100


READ_A_TABLE = [
    "price_book_ratios",
    "online_index_cost",
    "gc_T_equivalence",
    "bucket_plan",
    "op_cross_grid",
    "fn_map",
    "w18_estimate",
    "run_calendar",
    "gen_range",
]


@pytest.mark.parametrize("name", READ_A_TABLE)
def test_reads_a_table(spark, sf, name):
    """Queries that once made their data up."""
    assert any(f.startswith(f"file://{sf}/") for f in QUERIES[name](spark, sf).inputFiles())
