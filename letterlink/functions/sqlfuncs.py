"""Registers functions over a trained model, so that SQL can score and extract."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from letterlink.config import LinkConfig
from letterlink.operators.model import CooccurrenceModel
from letterlink.operators.score import DenseModel


def linked_spans(scores: list[float], threshold: float, config: LinkConfig = LinkConfig()) -> list[tuple[int, int]]:
    """(start, end) of the runs of one sentence, letters counted from 1 and the end exclusive."""
    out, first = [], None
    for gap, s in enumerate([*scores, None], 1):
        s = None if s is None else round(s, 6)
        on = s is not None and (s >= threshold if config.inclusive else s > threshold)
        if on and first is None:
            first = gap
        elif not on and first is not None:
            if gap + 1 - first >= config.min_letters:
                out.append((first, gap + 1))
            first = None
    return out


def register(spark: SparkSession, model: CooccurrenceModel, prefix: str = "") -> None:
    """link_scores(s): scores of the gaps; linked_runs(s, theta): a table of start, end, seq. Names get the prefix.

    The model goes to every task, so it must be small (which is checked), and have no `by` columns.
    """
    if model.by:
        raise ValueError("SQL functions take one model")
    config = model.config
    dense = DenseModel([tuple(r) for r in model.small_table().collect()], config)

    @F.pandas_udf("array<double>")
    def link_scores(texts: pd.Series) -> pd.Series:
        return texts.map(lambda s: None if s is None else dense.scores(list(s)).tolist())

    @F.udtf(returnType="start int, end int, seq string")
    class LinkedRuns:
        def eval(self, s: str, theta: float) -> Iterator[tuple[int, int, str]]:
            if s is not None:
                for a, b in linked_spans(dense.scores(list(s)).tolist(), float(theta), config):
                    yield a, b, s[a - 1 : b - 1]

    spark.udf.register(f"{prefix}link_scores", link_scores)
    spark.udtf.register(f"{prefix}linked_runs", LinkedRuns)
    model.counts.createOrReplaceTempView(f"{prefix}letterlink_counts")
