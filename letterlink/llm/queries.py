"""Queries op1 to op10: each applies its operator to a whole table and derives digest columns from what it returns."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from letterlink.llm import bpe, language, media, mixing, neighbours, quality, resharding, simhash, token_files, toxicity
from letterlink.llm.common import id_fold, table


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = mixing.plan(table(spark, sf_dir, "documents", "doc_id", "text", "source"))
    per_source = made.sources.select("number", F.col("size").alias("source_size"), "target")
    return made.taken().join(per_source, "number").select(F.col("id").alias("doc_id"), "size", "source_size", "target", "taken", "source")


def op2_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents = table(spark, sf_dir, "documents", "doc_id", "text", "lang")
    net = language.fit(documents.where(id_fold(4) != 2))
    found = language.identify(documents, net)
    return found.select("doc_id", (id_fold(4) == 2).alias("held_out"), "lang_pred", "score")


def op3_simhash_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents", "doc_id", "text"))
    return found.select("doc_id", simhash.as_hex(F.col("fp")).alias("fingerprint"), F.col("component").alias("component_id"))


def op4_align_audio(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The turns of all conversations, each rendered as a melody; every 50th conversation is looked for among all turns."""
    turns = table(spark, sf_dir, "conversations", "conv_id", "turn", "text")
    prints = media.fingerprints(turns, id_columns=["conv_id", "turn"], media_column="text", samples=media.sonify)
    return media.search(prints, id_columns=["conv_id", "turn"], expand=False)


def op5_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neighbours.search(table(spark, sf_dir, "embeddings", "vec_id", "embedding"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents = table(spark, sf_dir, "documents", "doc_id", "text")
    model = toxicity.fit(documents, table(spark, sf_dir, "labels", "doc_id", "toxic"), id_fold(5, "id") != 0)
    return toxicity.score(documents, model).withColumn("held_out", id_fold(5) == 0).select("doc_id", "held_out", "score", "predicted")


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents = table(spark, sf_dir, "documents", "doc_id", "text")
    model = quality.fit(documents, table(spark, sf_dir, "labels", "doc_id", "quality"), id_fold(3, "id") != 1)
    return quality.score(documents, model).withColumn("held_out", id_fold(3) == 1).select("doc_id", "held_out", "score", "predicted")


def op8_reshard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents moved from 16 shards to 24: the columns are of the files as they lie after the move."""
    moved = resharding.moved_files(table(spark, sf_dir, "documents", "doc_id", "text"))
    return resharding.with_slots(moved).select(
        F.col("id").alias("doc_id"), "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "old_shard"
    )


def op9_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip_digests(table(spark, sf_dir, "documents", "doc_id", "text"))


def op10_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    stored = token_files.write(table(spark, sf_dir, "documents", "doc_id", "text"))
    return token_files.read_digests(spark, stored).withColumnRenamed("id", "doc_id")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_mix_sources, op2_language, op3_simhash_groups, op4_align_audio, op5_neighbours, op6_toxicity, op7_quality, op8_reshard, op9_bpe_round_trip, op10_token_files)}

#: None of these can be said in SQL; tests/llm holds them against brute force, round trips or held-out labels (README says which).
SQL: dict[str, str] = {}
