"""Small tables that sum up corpora, scores and sequences."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from letterlink.operators.relational import top_k


def corpus_stats(corpus: str, messages: DataFrame, sentences: DataFrame, sender: Column, message: list[str]) -> DataFrame:
    """(corpus, messages, senders, sentences, letters, letters_per_sentence) of one corpus."""
    a = messages.agg(F.count("*").alias("messages"), F.count_distinct(sender).alias("senders"))
    b = sentences.agg(F.count("*").alias("sentences"), F.coalesce(F.sum(F.length("sentence")), F.lit(0)).cast("long").alias("letters"))
    both = a.crossJoin(b)  # one row each
    return both.select(F.lit(corpus).alias("corpus"), "messages", "senders", "sentences", "letters", F.round(F.col("letters") / F.nullif("sentences", F.lit(0)), 6).alias("letters_per_sentence"))


def top_sequences(runs: DataFrame, k: int) -> DataFrame:
    """(seq, n): the sequences that are extracted most often; ties by code points."""
    return top_k(runs.groupBy("seq").agg(F.count("*").alias("n")), k, [F.desc("n"), F.asc("seq")])


def score_histogram(scores: DataFrame, width: float = 0.5) -> DataFrame:
    """(bucket, n): gaps by the lower edge of their score's bucket."""
    return scores.select((F.floor(F.round("score", 6) / width) * width + F.lit(0.0)).alias("bucket")).groupBy("bucket").agg(F.count("*").alias("n"))


def score_summary(scores: DataFrame) -> DataFrame:
    s = F.round("score", 6)
    return scores.agg(F.count("*").alias("n"), F.round(F.avg(s), 6).alias("mean"), F.round(F.stddev_samp(s), 6).alias("std"), F.min(s).alias("min"), F.max(s).alias("max"))


def score_quantiles(scores: DataFrame, shares: list[float], *, exact: bool = True) -> DataFrame:
    """(share, score): exact quantiles, or approximate ones where the scores are too many to sort."""
    s = F.round("score", 6)
    one = scores.agg((F.percentile(s, F.array(*map(F.lit, shares))) if exact else F.approx_percentile(s, F.array(*map(F.lit, shares)))).alias("q"))
    return one.select(F.posexplode("q").alias("_i", "score")).select(F.element_at(F.array(*map(F.lit, shares)), F.col("_i") + 1).alias("share"), F.round("score", 6).alias("score"))


def pairs_in_runs(scores: DataFrame, runs: DataFrame, sentences: DataFrame, keys: list[str]) -> DataFrame:
    """(pair, n_gaps, n_gaps_in_runs, mean_score): how linked letter pairs are, and how often they stand inside a run."""
    at = scores.join(sentences.select(*keys, "bare"), keys).withColumn("pair", F.substring("bare", F.col("gap"), F.lit(2)))
    inside = runs.select(*keys, F.explode(F.sequence(F.col("start"), F.col("end") - 2)).alias("gap"), F.lit(1).alias("in_run"))
    both = at.join(inside, [*keys, "gap"], "left")
    millionths = F.round(F.col("score") * 1e6).cast("long")  # whole numbers add up alike in any order
    return both.groupBy("pair").agg(F.count("*").alias("n_gaps"), F.count("in_run").alias("n_gaps_in_runs"), F.round(F.sum(millionths) / F.count("*") / 1e6, 6).alias("mean_score"))


def unit_lengths(units: DataFrame, kind: Column, *, by: list[str]) -> DataFrame:
    """(by, units, letters, mean_len, letter_type, n, share): how long units are, and the share of each letter type in their letters.

    `kind` types the column `x`, one letter of a unit.
    """
    sizes = units.groupBy(*by).agg(F.count("*").alias("units"), F.sum(F.length("unit")).alias("letters"))
    typed = units.select(*by, F.explode(F.split("unit", "")).alias("x")).where("length(x) > 0").withColumn("letter_type", kind)
    each = typed.groupBy(*by, "letter_type").agg(F.count("*").alias("n")).join(sizes, by)
    return each.select(*by, "units", "letters", F.round(F.col("letters") / F.col("units"), 6).alias("mean_len"), "letter_type", "n", F.round(100 * F.col("n") / F.col("letters"), 6).alias("share"))


def letter_profile(letters: DataFrame, kind: Column, *, by: list[str]) -> DataFrame:
    """(by, letter_type, variety, n) of exploded letters `x`."""
    counts = letters.groupBy(*by, "x").agg(F.count("*").alias("c"))
    return counts.withColumn("letter_type", kind).groupBy(*by, "letter_type").agg(F.count("*").alias("variety"), F.sum("c").alias("n"))
