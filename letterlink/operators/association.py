"""Mutual information of letter pairs at a distance, with its damping."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from letterlink.config import LinkConfig


def mutual_information(counts: DataFrame, config: LinkConfig = LinkConfig(), *, by: list[str] | None = None) -> DataFrame:
    """(by, d, x, y, n, mi, weighted): log2 of the pair's probability over the product of its letters', and that damped.

    `counts` holds letters as d = 0. All joins are on letters or on `by`, of which there are few.
    """
    by = by or []
    letters, pairs = counts.where("d = 0"), counts.where((F.col("d") > 0) & (F.col("d") <= config.d_max))
    total = letters.groupBy(*by).agg(F.sum("n").alias("letters_n"), F.count("*").alias("variety"))
    each = pairs.groupBy(*by, "d").agg(F.sum("n").alias("pairs_n"))
    left = letters.select(*by, "x", F.col("n").alias("x_n"))
    right = letters.select(*by, F.col("x").alias("y"), F.col("n").alias("y_n"))
    joined = pairs.join(left, [*by, "x"]).join(right, [*by, "y"]).join(each, [*by, "d"])
    joined = joined.join(total, by) if by else joined.crossJoin(total)
    whole = F.col("pairs_n") if config.pair_norm == "pairs" else F.col("letters_n")
    n, cells = F.col("n"), F.lit(0.0)
    if config.unseen == "additive":
        n, cells = n + F.lit(config.alpha), F.col("variety") * F.col("variety") * F.lit(config.alpha)
    expected = (F.col("x_n") / F.col("letters_n")) * (F.col("y_n") / F.col("letters_n"))
    mi = F.log2((n / (whole + cells)) / expected)
    damping = reduce(lambda w, d: F.when(F.col("d") == d, F.lit(config.damping(d))).otherwise(w), range(1, config.d_max + 1), F.lit(0.0))
    return joined.select(*by, "d", "x", "y", "n", mi.alias("mi"), (mi * damping).alias("weighted"))


def smoothed_unseen(counts: DataFrame, config: LinkConfig, *, by: list[str] | None = None) -> DataFrame:
    """(by, d, x, y, weighted) of the pairs of known letters without a count, under additive smoothing."""
    by = by or []
    letters = counts.where("d = 0")
    total = letters.groupBy(*by).agg(F.sum("n").alias("letters_n"), F.count("*").alias("variety"))
    each = counts.where((F.col("d") > 0) & (F.col("d") <= config.d_max)).groupBy(*by, "d").agg(F.sum("n").alias("pairs_n"))
    left = letters.select(*by, "x", F.col("n").alias("x_n"))
    right = letters.select(*by, F.col("x").alias("y"), F.col("n").alias("y_n"))
    grid = left.join(right, by).join(each, by).join(total, by) if by else left.crossJoin(right).crossJoin(each).crossJoin(total)  # letters x letters x d_max rows
    missing = grid.join(counts.where("d > 0").select(*by, "d", "x", "y"), [*by, "d", "x", "y"], "left_anti")
    whole = F.col("pairs_n") if config.pair_norm == "pairs" else F.col("letters_n")
    p = F.lit(config.alpha) / (whole + F.col("variety") * F.col("variety") * F.lit(config.alpha))
    mi = F.log2(p / ((F.col("x_n") / F.col("letters_n")) * (F.col("y_n") / F.col("letters_n"))))
    damping = reduce(lambda w, d: F.when(F.col("d") == d, F.lit(config.damping(d))).otherwise(w), range(1, config.d_max + 1), F.lit(0.0))
    return missing.select(*by, "d", "x", "y", (mi * damping).alias("weighted"))
