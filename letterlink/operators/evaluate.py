"""How many units the extractor recovers: whole, in part, or not at all."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from letterlink.operators.relational import overlap_join

CRITERIA = ("covered", "exact", "host_word")


def outcomes(units: DataFrame, runs: DataFrame, keys: list[str], criteria: tuple[str, ...] = CRITERIA) -> DataFrame:
    """The units, with a column for each criterion that is success, partial or failed, by one join with the runs.

    `covered`: one run holds the whole unit. `exact`: a run is the unit. `host_word`: a run holds the whole word around
    it (tok_start, tok_end). Partial is any other overlap.
    """
    met = overlap_join(units, runs.select(*keys, "start", "end"), keys, "left")
    s, e, rs, re_ = (F.col(c) for c in ("start", "end", "right_start", "right_end"))
    whole = {"covered": (rs <= s) & (re_ >= e), "exact": (rs == s) & (re_ == e)}
    if "host_word" in criteria:
        whole["host_word"] = (rs <= F.col("tok_start")) & (re_ >= F.col("tok_end"))
    grades = [F.max(F.when(rs.isNull(), 0).when(whole[c], 2).otherwise(1)).alias(c) for c in criteria]
    best = met.groupBy(*units.columns).agg(*grades)
    return best.withColumns({c: F.when(F.col(c) == 2, "success").when(F.col(c) == 1, "partial").otherwise("failed") for c in criteria})


def outcome(units: DataFrame, runs: DataFrame, keys: list[str], *, criterion: str = "covered") -> DataFrame:
    """The units with `outcome` by one criterion (see `outcomes`)."""
    return outcomes(units, runs, keys, (criterion,)).withColumnRenamed(criterion, "outcome")


def counts() -> list[Column]:
    """total, success, partial, failed of a group of outcomes."""
    return [F.count("*").alias("total"), *(F.count_if(F.col("outcome") == o).alias(o) for o in ("success", "partial", "failed"))]


def band(n: Column) -> Column:
    """Frequency bands that part all frequencies."""
    return F.when(n >= 10, "10 and over").when(n >= 3, "3 to 9").when(n == 2, "2").otherwise("1")


def with_frequency(units: DataFrame, *, by: list[str] | None = None) -> DataFrame:
    """Adds n_occ: how often the unit's lower-case string occurs among the units (of the same `by`)."""
    named = units.withColumn("_form", F.lower("unit"))
    times = named.groupBy(*(by or []), "_form").agg(F.count("*").alias("n_occ"))  # counts meet before they move: no word is one task
    return named.join(times, [*(by or []), "_form"]).drop("_form")


def failures(tokens: DataFrame, parsed: DataFrame, keys: list[str]) -> DataFrame:
    """Tokens without an undefined letter that the parser cuts elsewhere than at their ends."""
    words = tokens.withColumns({"_start": F.col("start"), "_end": F.col("end"), "start": F.col("tok_start"), "end": F.col("tok_end")})
    met = overlap_join(words, parsed.select(*keys, "start", "end", "tag"), keys).withColumns({"start": F.col("_start"), "end": F.col("_end")})
    met = met.groupBy(*tokens.columns).agg(F.count("*").alias("_n"), F.min("right_start").alias("_s"), F.max("right_end").alias("_e"), F.count_if(F.col("tag") == "undefined").alias("_u"))
    wrong = (F.col("_n") > 1) | (F.col("_s") != F.col("tok_start")) | (F.col("_e") != F.col("tok_end"))
    return met.where((F.col("_u") == 0) & wrong).drop("_n", "_s", "_e", "_u")


def boundary_quality(scores: DataFrame, tokens: DataFrame, keys: list[str], thresholds: list[float]) -> DataFrame:
    """(theta, precision, recall, f1) of cutting where the score is not over theta, against the blanks of the text."""
    truth = tokens.where("tok_start > 1").select(*keys, (F.col("tok_start") - 1).alias("gap"), F.lit(1).alias("cut"))
    both = scores.join(truth, [*keys, "gap"], "left").select(F.round("score", 6).alias("score"), F.coalesce("cut", F.lit(0)).alias("cut"))
    each = both.withColumn("theta", F.explode(F.array(*(F.lit(float(t)) for t in thresholds))))
    low = F.col("score") <= F.col("theta")
    sums = each.groupBy("theta").agg(F.count_if(low & (F.col("cut") == 1)).alias("hit"), F.count_if(low).alias("said"), F.sum("cut").alias("true"))
    p, r = F.col("hit") / F.nullif("said", F.lit(0)), F.col("hit") / F.nullif("true", F.lit(0))
    f1 = 2 * F.col("hit") / F.nullif(F.col("said") + F.col("true"), F.lit(0))
    return sums.select("theta", F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(f1, 6).alias("f1"))


def shares(success: int, partial: int, failed: int) -> tuple[float, float, float]:
    """Percentages of the three outcomes, rounded to two digits."""
    total = success + partial + failed
    return tuple(round(100 * x / total, 2) for x in (success, partial, failed)) if total else (0.0, 0.0, 0.0)


def sum_check(rows: list[tuple[int, ...]], printed: tuple[int, ...]) -> list[int]:
    """Columns of a printed table whose rows do not add up to its total."""
    return [k for k, t in enumerate(printed) if sum(r[k] for r in rows) != t]
