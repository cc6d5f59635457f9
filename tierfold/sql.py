"""The methods for SQL users: functions and views registered in a session."""

from __future__ import annotations

from pyspark.sql import SparkSession

from tierfold.functions.chunking import chunk_text_udtf
from tierfold.operators.dedup import collapse, select_new_blocks
from tierfold.pricing import price_book


def register_sql(spark: SparkSession) -> None:
    """Register price_book (view), chunk_text (table function), and the cost expressions as SQL functions.

    storage_units(n_bytes, days, byte_day), insert_units(n_bytes, put, capacity), placement_units(...) and
    gc_ratio(live, dead, capacity, days, get, put, retrieval, byte_day).
    """
    price_book(spark).createOrReplaceTempView("price_book")
    chunk_text_udtf(spark)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION storage_units(n_bytes BIGINT, days BIGINT, byte_day BIGINT) RETURNS BIGINT RETURN n_bytes * days * byte_day")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION insert_units(n_bytes BIGINT, put BIGINT, capacity BIGINT) RETURNS BIGINT RETURN CAST(round(n_bytes * put / capacity) AS BIGINT)")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION placement_units(n_bytes BIGINT, days BIGINT, reads_day DOUBLE, capacity BIGINT, byte_day BIGINT, put BIGINT, get BIGINT, retrieval BIGINT, egress BIGINT) RETURNS BIGINT "
        "RETURN CAST(round(n_bytes * put / capacity) AS BIGINT) + CAST(round(n_bytes * days * byte_day + days * reads_day * (get * 1.0D + n_bytes * (retrieval + egress))) AS BIGINT)"
    )
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION gc_ratio(live BIGINT, dead BIGINT, capacity BIGINT, days BIGINT, get BIGINT, put BIGINT, retrieval BIGINT, byte_day BIGINT) RETURNS DOUBLE "
        "RETURN round(try_divide(round(get + live * retrieval + live * put / capacity), CAST(dead * days * byte_day AS DOUBLE)), 6)"
    )


def new_blocks_view(spark: SparkSession, recipes: str, index: str, name: str = "new_blocks") -> None:
    """A view of the blocks in the table `recipes` that the table `index` lacks."""
    select_new_blocks(collapse(spark.table(recipes)), spark.table(index)).createOrReplaceTempView(name)
