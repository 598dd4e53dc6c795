"""A trained model: counts, totals derived from them, and the configuration that they were made with."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from letterlink.config import LinkConfig
from letterlink.operators.association import mutual_information
from letterlink.operators.pairs import count_all, merge_counts
from letterlink.operators.score import gap_scores, is_small, scoring_table
from letterlink.sources.durable import settled
from letterlink.sources.text import bare, chunk, to_letters


@dataclass(frozen=True)
class CooccurrenceModel:
    """`counts` has d, x, y, n (letters as d = 0), and the columns `by` where several models share a frame."""

    counts: DataFrame
    config: LinkConfig
    by: tuple[str, ...] = ()

    @classmethod
    def build(cls, letters: DataFrame, config: LinkConfig = LinkConfig(), by: tuple[str, ...] = ()) -> CooccurrenceModel:
        """Count the pairs of sentences; long ones are cut into chunks, so that no task holds the letters of one alone."""
        return cls(count_all(chunk(letters, config), config, by=list(by)), config, by)

    def merge(self, other: CooccurrenceModel, weight: float | None = None) -> CooccurrenceModel:
        """Counts of both; `weight` multiplies those of the other."""
        if other.config != self.config or other.by != self.by:
            raise ValueError("models of different configurations don't add up")
        return CooccurrenceModel(merge_counts(self.counts, other.counts, weights=[1.0, weight] if weight is not None else None, by=list(self.by)), self.config, self.by)

    def prune(self, least: int) -> tuple[CooccurrenceModel, DataFrame]:
        """Without pairs of fewer than `least` counts; and (by, d, lost, total) of what this leaves out."""
        pairs = self.counts.where("d > 0")
        lost = pairs.groupBy(*self.by, "d").agg(F.sum(F.when(F.col("n") < least, F.col("n")).otherwise(0)).alias("lost"), F.sum("n").alias("total"))
        return CooccurrenceModel(self.counts.where((F.col("d") == 0) | (F.col("n") >= least)), self.config, self.by), lost

    def small_table(self) -> DataFrame:
        """The scoring table, for callers that send it to the driver; raises where it is too large for that."""
        if not is_small(table := self.table()):
            raise ValueError("the scoring table is too large for one machine")
        return table

    def mi(self) -> DataFrame:
        return mutual_information(self.counts, self.config, by=list(self.by))

    def table(self) -> DataFrame:
        return scoring_table(self.counts, self.mi(), self.config, by=list(self.by))

    def score(self, letters: DataFrame, keys: list[str], *, plan: str = "wide", small: bool | None = None) -> DataFrame:
        """Scores of sentences (see `gap_scores`), by a scoring table that is made once for the model."""
        return gap_scores(letters, self._settled_table, keys, self.config, by=list(self.by), plan=plan, small=small)

    @cached_property
    def _settled_table(self) -> DataFrame:
        """The scoring table, written: plans look it up for every distance. The counts, a small table, are kept, so that
        texts are counted once."""
        kept = CooccurrenceModel(self.counts.persist(), self.config, self.by)
        return settled(kept.table(), "scoring")

    def curve(self, sentence: str, *, by: dict[str, str] | None = None) -> DataFrame:
        """(gap, left, right, score): the score graph of one sentence, for the model that `by` names where there are several."""
        by = by or {}
        spark = self.counts.sparkSession
        columns = ", ".join(["_k int", "sentence string", *(f"{b} string" for b in self.by)])
        one = to_letters(spark.createDataFrame([(0, sentence, *(by[b] for b in self.by))], columns), self.config)
        x = bare(F.lit(sentence), self.config)
        scores = self.score(one, ["_k"])
        return scores.select("gap", F.substring(x, F.col("gap"), F.lit(1)).alias("left"), F.substring(x, F.col("gap") + 1, F.lit(1)).alias("right"), "score").orderBy("gap")

    def save(self, path: str) -> None:
        """Parquet by distance, and the configuration as a text file beside it."""
        spark = self.counts.sparkSession
        self.counts.write.mode("overwrite").partitionBy("d").parquet(f"{path}/counts")
        spark.createDataFrame([(self.config.to_json(), ",".join(self.by))], "config string, by string").coalesce(1).write.mode("overwrite").json(f"{path}/manifest")

    @classmethod
    def load(cls, spark: SparkSession, path: str, expect: LinkConfig | None = None) -> CooccurrenceModel:
        row = spark.read.schema("config string, by string").json(f"{path}/manifest").first()
        config = LinkConfig.from_json(row["config"])
        if expect is not None and expect != config:
            raise ValueError("the stored model has another configuration")
        counts = spark.read.parquet(f"{path}/counts")
        return cls(counts.withColumn("d", F.col("d").cast("int")), config, tuple(b for b in row["by"].split(",") if b))
