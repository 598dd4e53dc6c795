"""From scores to sequences: runs over a threshold, sweeps of thresholds, cuts at valleys, and two older baselines."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from letterlink.config import LinkConfig
from letterlink.operators.relational import islands


def _linked(config: LinkConfig, threshold: Column) -> Column:
    score = F.round("score", 6)
    return score >= threshold if config.inclusive else score > threshold


def runs(scores: DataFrame, sentences: DataFrame, keys: list[str], threshold: float | Column, config: LinkConfig = LinkConfig(), *, extra: list[str] | None = None) -> DataFrame:
    """(keys, extra, start, end, seq, min_score, mean_score, max_score): maximal stretches whose inner gaps all link.

    Letters are counted from 1 and `end` is exclusive. `sentences` has the keys and `bare`, the sentence as counted.
    `extra` are columns of the scores that part one sentence's scores, such as a threshold.
    """
    keyed = [*keys, *(extra or [])]
    limit = threshold if isinstance(threshold, Column) else F.lit(threshold)
    linked = islands(scores.where(_linked(config, limit)), keyed, "gap")
    spans = linked.groupBy(*keyed, "island").agg(F.min("gap").alias("start"), (F.max("gap") + 2).alias("end"), F.min("score").alias("min_score"), F.avg("score").alias("mean_score"), F.max("score").alias("max_score"))
    spans = spans.where(F.col("end") - F.col("start") >= config.min_letters).drop("island")
    joined = spans.join(sentences.select(*keys, "bare"), keys)
    return joined.select(*keyed, "start", "end", F.substring("bare", F.col("start"), F.col("end") - F.col("start")).alias("seq"), "min_score", "mean_score", "max_score")


def sweep(scores: DataFrame, keys: list[str], thresholds: list[float], config: LinkConfig = LinkConfig()) -> DataFrame:
    """(keys, theta, start, end) for each threshold, in one pass over the scores."""
    each = scores.withColumn("theta", F.explode(F.array(*(F.lit(float(t)) for t in thresholds))))
    linked = islands(each.where(_linked(config, F.col("theta"))), [*keys, "theta"], "gap")
    spans = linked.groupBy(*keys, "theta", "island").agg(F.min("gap").alias("start"), (F.max("gap") + 2).alias("end")).drop("island")
    return spans.where(F.col("end") - F.col("start") >= config.min_letters)


def sweep_summary(spans: DataFrame) -> DataFrame:
    """(theta, runs, letters, mean_len, max_len)."""
    length = F.col("end") - F.col("start")
    return spans.groupBy("theta").agg(F.count("*").alias("runs"), F.sum(length).cast("long").alias("letters"), F.round(F.avg(length), 6).alias("mean_len"), F.max(length).cast("int").alias("max_len"))


def _pieces(cuts: DataFrame, sentences: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, start, end, segment): whole sentences cut before the letters `start`."""
    starts = cuts.unionByName(sentences.select(*keys, F.lit(1).alias("start")))
    ends = starts.join(sentences.select(*keys, "bare"), keys)
    following = F.lead("start").over(Window.partitionBy(*keys).orderBy("start"))
    spans = ends.withColumn("end", F.coalesce(following, F.length("bare") + 1))
    return spans.select(*keys, "start", "end", F.substring("bare", F.col("start"), F.col("end") - F.col("start")).alias("segment"))


def segment(scores: DataFrame, sentences: DataFrame, keys: list[str], *, rule: str = "local_min", threshold: float = 0.0) -> DataFrame:
    """(keys, start, end, segment): the whole sentence, cut at its valleys.

    `local_min` cuts where a score is below the one before and not above the one after it; `below` cuts where it is under
    the threshold. A sentence of one letter is one segment.
    """
    w = Window.partitionBy(*keys).orderBy("gap")
    score = F.round("score", 6)
    low = (score < F.lag(score).over(w)) & (score <= F.lead(score).over(w)) if rule == "local_min" else score < F.lit(threshold)
    cuts = scores.withColumn("cut", F.coalesce(low, F.lit(False))).where("cut").select(*keys, (F.col("gap") + 1).alias("start"))
    return _pieces(cuts, sentences, keys)


def frequent_ngrams(sentences: DataFrame, shortest: int, longest: int, *, least: int = 2, column: str = "bare") -> DataFrame:
    """(ngram, n): substrings of `shortest` to `longest` letters that occur `least` times or more."""
    n = F.length(column)
    at = sentences.where(n >= shortest).select(F.col(column).alias("s"), F.explode(F.sequence(F.lit(1), n - shortest + 1)).alias("i"))
    cut = F.explode(F.transform(F.sequence(F.lit(shortest), F.least(F.lit(longest), F.length("s") - F.col("i") + 1)), lambda k: F.substring("s", F.col("i"), k)))
    return at.select(cut.alias("ngram")).groupBy("ngram").agg(F.count("*").alias("n")).where(F.col("n") >= least)


def branching_entropy(sentences: DataFrame, order: int, *, column: str = "bare") -> DataFrame:
    """(context, n, entropy): of the letter after each context of `order` letters, in bits."""
    n = F.length(column)
    at = sentences.where(n > order).select(F.col(column).alias("s"), F.explode(F.sequence(F.lit(1), n - order)).alias("i"))
    pairs = at.select(F.substring("s", F.col("i"), F.lit(order)).alias("context"), F.substring("s", F.col("i") + order, F.lit(1)).alias("y"))
    counts = pairs.groupBy("context", "y").agg(F.count("*").alias("c"))
    w = F.sum("c").alias("n")
    sums = counts.groupBy("context").agg(w, F.sum(F.col("c") * F.log2("c")).alias("part"))
    return sums.select("context", "n", (F.round(F.log2("n") - F.col("part") / F.col("n"), 6) + F.lit(0.0)).alias("entropy"))


def entropy_gaps(sentences: DataFrame, keys: list[str], order: int = 2, *, column: str = "bare") -> DataFrame:
    """(keys, gap, entropy): the branching entropy of the context before each gap; high where units end."""
    table = branching_entropy(sentences, order, column=column)
    n = F.length(column)
    at = sentences.where(n > order).select(*keys, F.col(column).alias("s"), F.explode(F.sequence(F.lit(order), n - 1)).alias("gap"))
    at = at.withColumn("context", F.substring("s", F.col("gap") - order + 1, F.lit(order)))
    return at.join(table, "context").select(*keys, "gap", "entropy")


def entropy_segments(sentences: DataFrame, keys: list[str], order: int = 2, *, column: str = "bare") -> DataFrame:
    """(keys, start, end, segment): sentences cut at the peaks of branching entropy, above the gap before and not below the next."""
    w = Window.partitionBy(*keys).orderBy("gap")
    e = F.col("entropy")
    peak = (e > F.lag("entropy").over(w)) & (e >= F.lead("entropy").over(w))
    gaps = entropy_gaps(sentences, keys, order, column=column).withColumn("cut", F.coalesce(peak, F.lit(False)))
    return _pieces(gaps.where("cut").select(*keys, (F.col("gap") + 1).cast("int").alias("start")), sentences, keys)
