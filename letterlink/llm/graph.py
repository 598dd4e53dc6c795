"""Connected components of a graph too large for the driver: alternating large-star and small-star rounds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from letterlink.llm.common import written


def _state(edges: DataFrame) -> tuple[int, int]:
    row = edges.agg(F.count("*"), F.bit_xor(F.xxhash64("big", "small"))).first()
    return row[0], row[1] or 0


def _relabelled(edges: DataFrame, nearest: DataFrame) -> DataFrame:
    """Each edge goes from its larger end to the smallest neighbour of its smaller end."""
    better = nearest.select(F.col("node").alias("small"), "least")
    moved = edges.join(better, "small", "left").select("big", F.coalesce("least", "small").alias("small"))
    return moved


def components(edges: DataFrame, *, rounds: int = 60) -> DataFrame:
    """(node, component) for every node of an edge, where component is the least node that it reaches.

    `edges` has the columns a and b, which compare; nulls and loops are left out. Each round writes its edges to the
    shared folder. A node's neighbours are met by aggregates and joins alone, so that a hub is split as any skewed key.
    """
    now = written(edges.where("a <> b").select(F.greatest("a", "b").alias("big"), F.least("a", "b").alias("small")).distinct(), "edges")
    state = _state(now)
    for _ in range(rounds):
        if not state[0]:
            break
        # large star: what lies above a node goes to the least node of its neighbourhood
        least = now.groupBy(F.col("big").alias("node")).agg(F.min("small").alias("least"))
        large = _relabelled(now, least).where("big <> small").distinct()
        # small star: a node and what lies below it go to the least of them
        lower = large.groupBy(F.col("big").alias("node")).agg(F.min("small").alias("least"))
        pairs = large.join(lower, large["big"] == lower["node"])
        down = pairs.select(F.col("small").alias("big"), F.col("least").alias("small")).where("big <> small")
        star = lower.select(F.col("node").alias("big"), F.col("least").alias("small"))
        now = written(down.unionByName(star).distinct(), "edges")
        previous, state = state, _state(now)
        if state == previous:
            break
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    stars = now.select(F.col("big").alias("node"), F.col("small").alias("component"))
    return stars.unionByName(now.select(F.col("small").alias("node"), F.col("small").alias("component")).distinct())
