"""A corpus pipeline of five stages: language, toxicity, near-duplicates, mixing, tokens."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from letterlink.llm import bpe, language, minhash, mixing, toxicity
from letterlink.llm.common import discard, fresh_names, id_fold, intermediates, table, written

def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep documents in which the network finds one of the languages that the labels of this corpus name; texts that are
    null or have no letter are in none, and go."""
    net = language.fit(docs.where(id_fold(4) != 2))
    found, share = fresh_names(docs.columns, "lang_pred", "lang_score")
    return language.annotate(docs, net, names=(found, share)).where(F.col(found) != language.UNKNOWN).select(*docs.columns)


def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep documents that the grammar does not call toxic."""
    model = toxicity.fit(docs, table(spark, sf_dir, "labels", "doc_id", "toxic"), id_fold(5, "id") != 0)
    (name,) = fresh_names(docs.columns, "toxic_score")
    return toxicity.annotate(docs, model, name=name).where(F.col(name) < 0.5).select(*docs.columns)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one document of each group linked by a similarity of 0.8 or more of sets of five-word shingles; fingerprints and
    their deletion variants find pairs, bands of minima those whose fingerprints lie too far apart."""
    return minhash.keep_one(docs)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Draw the mix of sources; a row for each pass in which it takes words of a document."""
    return mixing.mixed_documents(docs)


def token_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every text: doc_id, ids, n_tokens."""
    return bpe.encode_column(docs).withColumn("n_tokens", F.size("ids"))


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language", language_stage),
    ("toxicity", toxicity_stage),
    ("near_duplicates", near_duplicate_stage),
    ("mixing", mixing_stage),
    ("tokens", token_stage),
]

#: No stage but the mix could be said in SQL; tests/llm holds the stages against brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`; each but the last is written to the shared folder and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    last = ""
    for name, stage in STAGES[:-1]:
        before = intermediates()
        docs = written(stage(spark, docs, sf_dir), name)
        # what the stage has left on the way; the last folder is its output
        discard(spark, [p for p in intermediates()[:-1] if p not in before or p == last])
        last = intermediates()[-1]
    return STAGES[-1][1](spark, docs, sf_dir)
