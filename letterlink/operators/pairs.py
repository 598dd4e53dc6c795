"""Counts of letters and of ordered letter pairs at each distance, in one aggregate with a map-side combine."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from letterlink.config import LinkConfig


def explode_pairs(letters: DataFrame, config: LinkConfig = LinkConfig(), *, by: list[str] | None = None) -> DataFrame:
    """(by, d, x, y) for each pair of letters d apart, and (by, 0, x, '') for each letter.

    With the column `own` of chunked letters, only pairs whose left letter is the chunk's own are made.
    """
    by = by or []
    at = letters.select(*by, *(["own"] if "own" in letters.columns else []), "letters", F.posexplode("letters").alias("i", "x"))
    if "own" in letters.columns:
        at = at.where(F.col("i") < F.col("own"))
    ends = [F.struct(F.lit(0).alias("d"), F.lit("").alias("y"))]
    ends += [F.struct(F.lit(d).alias("d"), F.get("letters", F.col("i") + d).alias("y")) for d in range(1, config.d_max + 1)]
    return at.select(*by, "x", F.inline(F.array(*ends))).where(F.col("y").isNotNull()).select(*by, "d", "x", "y")


def count_all(letters: DataFrame, config: LinkConfig = LinkConfig(), *, by: list[str] | None = None) -> DataFrame:
    """(by, d, x, y, n): counts of pairs, and of letters as d = 0. A task ships each distinct pair once at most."""
    return explode_pairs(letters, config, by=by).groupBy(*(by or []), "d", "x", "y").agg(F.count("*").alias("n"))


def count_letters(letters: DataFrame, *, by: list[str] | None = None) -> DataFrame:
    """(by, x, n)."""
    return letters.select(*(by or []), F.explode("letters").alias("x")).groupBy(*(by or []), "x").agg(F.count("*").alias("n"))


def count_pairs(letters: DataFrame, config: LinkConfig = LinkConfig(), *, by: list[str] | None = None) -> DataFrame:
    """(by, d, x, y, n) for distances from 1."""
    return explode_pairs(letters, config, by=by).where("d > 0").groupBy(*(by or []), "d", "x", "y").agg(F.count("*").alias("n"))


def merge_counts(*counts: DataFrame, weights: list[float] | None = None, by: list[str] | None = None) -> DataFrame:
    """Sum of several counts, which is what training on all their texts would give; weights count a domain more or less."""
    out = None
    for k, c in enumerate(counts):
        c = c.withColumn("n", F.col("n") * F.lit(weights[k])) if weights else c
        out = c if out is None else out.unionByName(c)
    return out.groupBy(*(by or []), "d", "x", "y").agg(F.sum("n").alias("n"))
