"""Adapting a model to a domain by adding the counts of its texts, and the curves that show it."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from letterlink.config import LinkConfig
from letterlink.operators.association import mutual_information
from letterlink.operators.pairs import explode_pairs
from letterlink.operators.relational import top_k
from letterlink.operators.score import gap_scores, scoring_table

#: Stands for "all sentences of the target" in the column k.
ALL = -1


def without_copies(train: DataFrame, test: DataFrame, *, by: list[str] | None = None, column: str = "bare") -> DataFrame:
    """Training sentences that do not stand in the test split too."""
    return train.join(test.select(*(by or []), column).distinct(), [*(by or []), column], "left_anti")


def staged(target: DataFrame, order: list[str], sizes: list[int], *, by: list[str] | None = None) -> DataFrame:
    """Adds `stage`: the number, from 1, of the first of the sizes within which the sentence falls; the last is for the rest.

    Only as many sentences as the largest size are ranked.
    """
    by = by or []
    head = top_k(target, max(sizes), [F.col(c) for c in order], per=by or None)
    if not by:
        head = head.withColumn("rank", F.row_number().over(Window.orderBy(*order)))  # max(sizes) rows
    stage = F.lit(len(sizes) + 1)
    for k, size in reversed(list(enumerate(sizes, 1))):
        stage = F.when(F.col("rank") <= size, F.lit(k)).otherwise(stage)
    keys = list(dict.fromkeys([*by, *order]))
    ranked = head.select(*keys, stage.alias("stage"))
    return target.join(ranked, keys, "left").withColumn("stage", F.coalesce("stage", F.lit(len(sizes) + 1)))


def stage_counts(base: DataFrame, target: DataFrame, stages: int, config: LinkConfig = LinkConfig(), *, by: list[str] | None = None) -> DataFrame:
    """(by, stage, d, x, y, n): counts of the base and of the target's sentences up to each stage, from 0.

    Both frames have letters, and `target` has stages from 1; the base is added to every value of `by`. One pass over
    the texts: what grows with the stages are counts.
    """
    by = by or []
    own = explode_pairs(target, config, by=[*by, "stage"]).groupBy(*by, "stage", "d", "x", "y").agg(F.count("*").alias("n"))
    shared = explode_pairs(base, config).groupBy("d", "x", "y").agg(F.count("*").alias("n")).withColumn("stage", F.lit(0))
    if by:
        shared = shared.crossJoin(target.select(*by).distinct())
    parts = own.unionByName(shared.select(*by, "stage", "d", "x", "y", "n"))
    reach = parts.withColumn("stage", F.explode(F.sequence(F.col("stage"), F.lit(stages))))
    return reach.groupBy(*by, "stage", "d", "x", "y").agg(F.sum("n").alias("n"))


def learning_scores(base: DataFrame, target: DataFrame, probe: DataFrame, keys: list[str], stages: int, config: LinkConfig = LinkConfig(), *, by: list[str] | None = None) -> DataFrame:
    """(keys, by, stage, gap, score): scores of the probe sentences under the model of every stage."""
    by = by or []
    counts = stage_counts(base, target, stages, config, by=by).persist()  # small, and asked for by each distance
    under = [*by, "stage"]
    table = scoring_table(counts, mutual_information(counts, config, by=under), config, by=under)
    asked = probe.withColumn("stage", F.explode(F.sequence(F.lit(0), F.lit(stages))))
    return gap_scores(asked, table, keys, config, by=under)


def curve_summary(scores: DataFrame, groups: list[str], threshold: float) -> DataFrame:
    """(groups, mean, std, share_over) of the rounded scores."""
    s = F.round("score", 6)
    return scores.groupBy(*groups).agg(F.round(F.avg(s), 6).alias("mean"), F.round(F.stddev_samp(s), 6).alias("std"), F.round(F.avg((s > threshold).cast("double")), 6).alias("share_over"))
