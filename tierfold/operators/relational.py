"""Joins that Spark has no operator for, written so that they stay equi-joins."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(left: DataFrame, point: str, right: DataFrame, low: str, high: str, width: int, keys: list[str] | None = None) -> DataFrame:
    """Rows with low <= point < high, by bins of `width`: a range goes to each bin it touches, a point to its own."""
    keys = keys or []
    bins = F.explode(F.sequence(F.floor(F.col(low) / width), F.floor((F.col(high) - 1) / width)))
    a = left.withColumn("_bin", F.floor(F.col(point) / width))
    b = right.where(F.col(high) > F.col(low)).withColumn("_bin", bins)
    return a.join(b, [*keys, "_bin"]).where((F.col(point) >= F.col(low)) & (F.col(point) < F.col(high))).drop("_bin")


def as_of_join(left: DataFrame, left_time: str, right: DataFrame, right_time: str, keys: list[str], carry: list[str]) -> DataFrame:
    """left with the columns `carry` of the last right row of its keys at or before its time; one sort by keys and time."""
    none = [F.lit(None).cast(right.schema[c].dataType).alias(c) for c in carry]
    own = left.select(*(F.col(c).alias(f"_l_{c}") for c in left.columns), *keys, F.col(left_time).alias("_t"), F.lit(1).alias("_side"), *(n.alias(f"_r_{c}") for n, c in zip(none, carry, strict=True)))
    other = right.select(*(F.lit(None).cast(left.schema[c].dataType).alias(f"_l_{c}") for c in left.columns), *keys, F.col(right_time).alias("_t"), F.lit(0).alias("_side"), *(F.col(c).alias(f"_r_{c}") for c in carry))
    w = Window.partitionBy(*keys).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, 0)
    filled = own.union(other).withColumns({f"_r_{c}": F.last(F.col(f"_r_{c}"), ignorenulls=True).over(w) for c in carry})
    return filled.where("_side = 1").select(*(F.col(f"_l_{c}").alias(c) for c in left.columns), *(F.col(f"_r_{c}").alias(c) for c in carry))


def overlap_days(a_start: Column, a_end: Column, b_start: Column, b_end: Column) -> Column:
    """Days that two spans, ends exclusive, share."""
    return F.greatest(F.date_diff(F.least(a_end, b_end), F.greatest(a_start, b_start)), F.lit(0))


def snapshot_diff(snapshots: DataFrame, before: Column, after: Column, key: str = "fp") -> DataFrame:
    """Counts of added, kept and removed keys between two snapshots, by system."""
    both = snapshots.groupBy("system_id", key).agg(F.max(before.cast("int")).alias("b"), F.max(after.cast("int")).alias("a")).where("a + b > 0")
    n = lambda c: F.sum(c.cast("bigint"))
    return both.groupBy("system_id").agg(n((F.col("b") == 0) & (F.col("a") == 1)).alias("added"), n((F.col("b") == 1) & (F.col("a") == 1)).alias("kept"), n((F.col("b") == 1) & (F.col("a") == 0)).alias("removed"))


def fp_sample(df: DataFrame, share_of_256: int) -> DataFrame:
    """A sample by fingerprint prefix: the same blocks in every dataset."""
    return df.where(F.conv(F.hex(F.substring("fp", 1, 1)), 16, 10).cast("int") < share_of_256)
