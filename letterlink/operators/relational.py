"""Joins and windows that several operators need and the DataFrame API has no name for."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def islands(df: DataFrame, keys: list[str], position: str) -> DataFrame:
    """Adds `island`: equal for rows of a key whose positions follow one another without a gap."""
    w = Window.partitionBy(*keys).orderBy(position)
    return df.withColumn("island", F.col(position) - F.row_number().over(w))


def overlap_join(left: DataFrame, right: DataFrame, keys: list[str], how: str = "inner") -> DataFrame:
    """Rows of equal keys whose spans [start, end) overlap; the right span is named right_start, right_end."""
    named = right.select(*keys, F.col("start").alias("right_start"), F.col("end").alias("right_end"), *[c for c in right.columns if c not in (*keys, "start", "end")])
    a, b = left.alias("a"), named.alias("b")
    on = (F.col("a.start") < F.col("b.right_end")) & (F.col("b.right_start") < F.col("a.end"))
    for k in keys:
        on = on & (F.col(f"a.{k}") == F.col(f"b.{k}"))
    rest = [] if how in ("left_semi", "left_anti") else [F.col(f"b.{c}") for c in named.columns if c not in keys]
    return a.join(b, on, how).select("a.*", *rest)


def asof_join(left: DataFrame, right: DataFrame, keys: list[str], left_time: str, right_time: str, values: list[str]) -> DataFrame:
    """Each left row with the values of the last right row that is not later, in one window over both."""
    empty = [F.lit(None).cast(right.schema[v].dataType).alias(v) for v in values]
    a = left.select(*left.columns, F.col(left_time).alias("_at"), F.lit(1).alias("_side"), *empty)
    blank = [F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns if c not in keys]
    b = right.select(*keys, *blank, F.col(right_time).alias("_at"), F.lit(0).alias("_side"), *values)
    w = Window.partitionBy(*keys).orderBy("_at", "_side").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b)
    filled = both.withColumns({v: F.last(v, ignorenulls=True).over(w) for v in values})
    return filled.where("_side = 1").select(*left.columns, *values)


def top_k(df: DataFrame, k: int, order: list[Column], per: list[str] | None = None) -> DataFrame:
    """The first k rows by a total order, of all or of each group."""
    if not per:
        return df.orderBy(*order).limit(k)
    w = Window.partitionBy(*per).orderBy(*order)
    return df.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)
