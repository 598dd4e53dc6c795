"""Linking scores of the gaps between letters, by three plans that agree.

A pair at distance d straddles d gaps. With v_d(j) the damped association of letters j and j + d, and s_k(j) the sum of
v_d(j) over d > k, the score of gap i is the sum of s_k(i - k) over k < d_max: one row a letter and d_max lags.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from operator import add

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from letterlink.config import LinkConfig
from letterlink.operators.association import smoothed_unseen

#: Bytes of a scoring table that may be broadcast or sent to the driver, and what a row takes besides its letters.
BROADCAST_BYTES, ROW_BYTES = 64 << 20, 48


def is_small(table: DataFrame) -> bool:
    """Whether a scoring table may be broadcast; reads no more rows than fit, and adds up the bytes of those."""
    most = BROADCAST_BYTES // ROW_BYTES
    size = F.sum(F.octet_length("x") + F.octet_length("y") + ROW_BYTES)
    return (table.limit(most + 1).agg(size).first()[0] or 0) <= BROADCAST_BYTES


def scoring_table(counts: DataFrame, mi: DataFrame, config: LinkConfig, *, by: list[str] | None = None) -> DataFrame:
    """(by, d, x, y, weighted): what the plans look up, with smoothed unseen pairs where the policy asks for them."""
    out = mi.select(*(by or []), "d", "x", "y", "weighted")
    return out.unionByName(smoothed_unseen(counts, config, by=by)) if config.unseen == "additive" else out


def _absent(config: LinkConfig, d: int) -> float:
    return config.floor * config.damping(d) if config.unseen == "floor" else 0.0


def gap_scores(letters: DataFrame, table: DataFrame, keys: list[str], config: LinkConfig = LinkConfig(), *, by: list[str] | None = None, plan: str = "wide", small: bool | None = None) -> DataFrame:
    """(keys, by, gap, score): a row for each gap, counted from 1, between letters gap and gap + 1 of a sentence.

    `letters` has a row for each sentence. Without `small` the table's bytes are checked (see `is_small`), which computes it;
    a table that is not small is broadcast by no plan, and `wide` and `arrow` give way to `long`. Padded sentences give gaps
    between real letters only.
    """
    by = by or []
    if small is None:
        small = plan == "long" or is_small(table)
        plan = plan if small else "long"
    if plan == "arrow" and small:
        out = _arrow(letters, table, keys, config, by)
    elif plan == "wide":
        out = _wide(letters, table, keys, config, by, small)
    elif plan in ("long", "arrow"):
        out = _long(letters, table, keys, config, by)
    else:
        raise ValueError(f"no plan {plan!r}")
    if config.boundary == "pad":
        inside = (F.col("gap") > config.pad_left) & (F.col("gap") < F.col("_n") - config.pad_right)
        out = out.where(inside).withColumn("gap", F.col("gap") - config.pad_left)
    return out.select(*keys, *[b for b in by if b not in keys], F.col("gap").cast("int").alias("gap"), "score")


def _wide(letters: DataFrame, table: DataFrame, keys: list[str], config: LinkConfig, by: list[str], small: bool) -> DataFrame:
    keyed = list(dict.fromkeys([*keys, *by]))
    # sentences, not letters, go to where their windows will be
    placed = letters.select(*keyed, "letters").repartition(*[F.col(k) for k in keyed])
    at = placed.select(*keyed, "letters", F.posexplode("letters").alias("_i", "x"))
    at = at.select(*keyed, "x", (F.col("_i") + 1).alias("gap"), F.size("letters").alias("_n"), *(F.get("letters", F.col("_i") + d).alias(f"_y{d}") for d in range(1, config.d_max + 1)))
    for d in range(1, config.d_max + 1):
        part = table.where(F.col("d") == d).select(*by, "x", F.col("y").alias(f"_y{d}"), F.col("weighted").alias(f"_w{d}"))
        at = at.join(F.broadcast(part) if small else part, [*by, "x", f"_y{d}"], "left")
        value = F.coalesce(F.col(f"_w{d}"), F.lit(_absent(config, d)))
        at = at.withColumn(f"_w{d}", F.when(F.col(f"_y{d}").isNull(), F.lit(0.0)).otherwise(value))
    tails = {f"_s{k}": reduce(add, (F.col(f"_w{d}") for d in range(k + 1, config.d_max + 1))) for k in range(config.d_max)}
    w = Window.partitionBy(*keyed).orderBy("gap")
    at = at.select(*keyed, "gap", "_n", *(v.alias(k) for k, v in tails.items()))
    score = reduce(add, (F.col("_s0"), *(F.coalesce(F.lag(f"_s{k}", k).over(w), F.lit(0.0)) for k in range(1, config.d_max))))
    return at.withColumn("score", score).where("gap < _n").select(*keyed, "gap", "score", "_n")


def _long(letters: DataFrame, table: DataFrame, keys: list[str], config: LinkConfig, by: list[str]) -> DataFrame:
    keyed = list(dict.fromkeys([*keys, *by]))
    at = letters.select(*keyed, "letters", F.posexplode("letters").alias("_i", "x"))
    ends = F.array(*(F.struct(F.lit(d).alias("d"), F.get("letters", F.col("_i") + d).alias("y")) for d in range(1, config.d_max + 1)))
    pairs = at.select(*keyed, (F.col("_i") + 1).alias("_j"), "x", F.size("letters").alias("_n"), F.inline(ends)).where(F.col("y").isNotNull())
    met = pairs.join(table, [*by, "d", "x", "y"], "left")
    absent = reduce(lambda w, d: F.when(F.col("d") == d, F.lit(_absent(config, d))).otherwise(w), range(1, config.d_max + 1), F.lit(0.0))
    over = met.select(*keyed, "_n", F.explode(F.sequence(F.col("_j"), F.col("_j") + F.col("d") - 1)).alias("gap"), F.coalesce("weighted", absent).alias("w"))
    return over.groupBy(*keyed, "_n", "gap").agg(F.sum("w").alias("score"))


def _arrow(letters: DataFrame, table: DataFrame, keys: list[str], config: LinkConfig, by: list[str]) -> DataFrame:
    packed = score_arrays(letters, table, config, by=by)
    keyed = list(dict.fromkeys([*keys, *by]))
    return packed.select(*keyed, F.size("letters").alias("_n"), F.posexplode("scores").alias("_i", "score")).select(*keyed, (F.col("_i") + 1).alias("gap"), "score", "_n")


class DenseModel:
    """The scoring table as dense arrays over letter codes; code 0 is any letter that the model has not seen."""

    def __init__(self, rows: list[tuple], config: LinkConfig):
        self.config = config
        self.codes: dict[str, int] = {}
        for _, x, y, _ in rows:
            for c in (x, y):
                self.codes.setdefault(c, len(self.codes) + 1)
        v = len(self.codes) + 1
        self.values = np.empty((config.d_max, v, v))
        for d in range(1, config.d_max + 1):
            self.values[d - 1] = _absent(config, d)
        for d, x, y, w in rows:
            self.values[d - 1, self.codes[x], self.codes[y]] = w

    def scores(self, letters: list[str]) -> np.ndarray:
        n = len(letters)
        out = np.zeros(max(0, n - 1))
        code = np.fromiter((self.codes.get(c, 0) for c in letters), np.int64, n)
        for d in range(1, min(self.config.d_max, n - 1) + 1):
            v = self.values[d - 1][code[:-d], code[d:]]
            for k in range(d):
                out[k : k + len(v)] += v
        return out


def score_arrays(letters: DataFrame, table: DataFrame, config: LinkConfig = LinkConfig(), *, by: list[str] | None = None) -> DataFrame:
    """All columns of `letters` and `scores`, the scores of a sentence's gaps in order; narrow, for tables known to be small."""
    by = by or []
    models: dict[tuple, list[tuple]] = {}
    for r in table.select(*by, "d", "x", "y", "weighted").collect():  # found to be small
        models.setdefault(tuple(r[: len(by)]), []).append(tuple(r[len(by) :]))
    dense = {k: DenseModel(rows, config) for k, rows in models.items()}
    none = DenseModel([], config)
    schema = T.StructType([*letters.schema.fields, T.StructField("scores", T.ArrayType(T.DoubleType()))])
    columns = letters.columns
    at, of = columns.index("letters"), [columns.index(b) for b in by]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            groups = list(zip(*(batch.column(k).to_pylist() for k in of), strict=True)) if of else [()] * batch.num_rows
            values = [dense.get(g, none).scores(x) for g, x in zip(groups, batch.column(at).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(values, pa.list_(pa.float64()))], [*columns, "scores"])

    return letters.mapInArrow(run, schema)


def rounded(scores: DataFrame, digits: int = 6) -> DataFrame:
    """Scores as they are compared and shown; minus zero becomes zero."""
    return scores.withColumn("score", F.round("score", digits) + F.lit(0.0))
