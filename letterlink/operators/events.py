"""Other events than letters: ordered symbols of a key, such as a user's actions or a customer's orders."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def to_symbols(df: DataFrame, key: str, order: list[str], symbol: str, *, session_gap: float | None = None, time: str | None = None) -> DataFrame:
    """(key, sent_no, letters): the symbols of each key in order, as one sequence or parted where `time` rests `session_gap` seconds.

    A key's symbols are one array; a key with too many for a row is parted by sessions first.
    """
    rows = df.where(F.col(symbol).isNotNull() & F.col(key).isNotNull())
    if session_gap is None:
        rows = rows.withColumn("sent_no", F.lit(1))
    else:
        w = Window.partitionBy(key).orderBy(*order)
        seconds = F.unix_micros(F.col(time).cast("timestamp")) / 1e6
        rests = (seconds - F.lag(seconds).over(w) > session_gap).cast("int")
        rows = rows.withColumn("_new", F.coalesce(rests, F.lit(0)))
        rows = rows.withColumn("sent_no", (F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, 0)) + 1).cast("int"))
    packed = rows.groupBy(key, "sent_no").agg(F.sort_array(F.collect_list(F.struct(*order, F.col(symbol).alias("_symbol")))).alias("_rows"))
    return packed.select(key, "sent_no", F.transform("_rows", lambda r: r["_symbol"]).alias("letters"))


def window_pairs(df: DataFrame, key: str, order: list[str], symbol: str, time: str, width: str, slide: str | None = None, *, d_max: int = 5) -> DataFrame:
    """(begins, d, x, y, n): ordered pairs of a key's symbols up to d_max apart within tumbling or sliding windows of time.

    A task holds the symbols of a key in one window at most, never all of a key.
    """
    rows = df.where(F.col(symbol).isNotNull() & F.col(key).isNotNull())
    at = F.col(time).cast("timestamp")
    span = F.window(at, width, slide) if slide else F.window(at, width)
    placed = rows.select(key, *order, F.col(symbol).alias("x"), span.alias("_w"))
    w = Window.partitionBy(key, "_w").orderBy(*order)
    ahead = F.array(*(F.struct(F.lit(d).alias("d"), F.lead("x", d).over(w).alias("y")) for d in range(1, d_max + 1)))
    pairs = placed.withColumn("_ahead", ahead).select("_w", "x", F.inline("_ahead")).where(F.col("y").isNotNull())
    return pairs.groupBy("_w", "d", "x", "y").agg(F.count("*").alias("n")).select(F.col("_w.start").alias("begins"), "d", "x", "y", "n")
