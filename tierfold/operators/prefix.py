"""Sums over all rows before a row, without a task that holds a whole group."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def sums_before(df: DataFrame, group: list[str], key: str, value: str, name: str, width: int = 4096, levels: int = 2) -> DataFrame:
    """df with `name`: the sum of value over the rows of the group with smaller keys, 0 for the first.

    key is a whole number, different for each row of a group; value is whole too. Rows are summed by runs of `width` keys,
    the runs' sums by runs of runs, and so on for so many levels: a task holds at most `width` rows of a group below the top
    and (keys / width ^ levels) rows at the top. The runs come from the keys alone, so a repeated task makes the same ones.
    """
    at = f"_{name}{levels}"
    runs = df.withColumn(at, F.expr(f"cast((`{key}` - pmod(`{key}`, {width})) div {width} as bigint)"))
    tops = runs.groupBy(*group, at).agg(F.sum(value).alias("_sum"))
    if levels > 1:
        tops = sums_before(tops, group, at, "_sum", "_start", width, levels - 1)
    else:
        tops = tops.withColumn("_start", F.coalesce(F.sum("_sum").over(Window.partitionBy(*group).orderBy(at).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    inside = Window.partitionBy(*group, at).orderBy(key).rowsBetween(Window.unboundedPreceding, -1)
    rows = runs.withColumn("_inside", F.coalesce(F.sum(value).over(inside), F.lit(0)))
    return rows.join(tops.drop("_sum"), [*group, at]).withColumn(name, F.col("_start") + F.col("_inside")).select(*df.columns, name)
