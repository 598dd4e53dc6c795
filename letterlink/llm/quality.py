"""Quality by naive Bayes support vectors: a linear hinge-loss model over n-gram indicators scaled by log-count ratios.

A text's tokens are its words and its runs of punctuation. Its n-grams are the tokens themselves and sequences of one to
three token shapes (case, length, the punctuation itself, a repeat of the token before). Each n-gram that stands in a text
counts once, times the smoothed log ratio of its frequencies in the two classes; dual coordinate descent fits the margin.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from letterlink.llm.common import written
from letterlink.llm.toxicity import labelled_rows

#: Labelled rows that the model is fitted on at most, and features that n-grams are hashed to.
LABELLED, FEATURES = 8_000, 1 << 18
#: Features of all rows together that the driver gets.
ENTRIES = 20_000_000
#: Documents in which a feature must stand to count, smoothing of the counts, price of a margin's violation, rounds of descent.
LEAST, SMOOTH, PRICE, ROUNDS = 3, 1.0, 0.02, 12
REMEMBERED = 300_000
_TOKEN = re.compile(r"[^\W_]+|[^\w\s]+|_+")
_MIX = np.uint64(0x9E3779B97F4A7C15)
_REPEAT = 23


def shape(token: str) -> int:
    """A number below 1024 for what a token looks like."""
    if token[0].isalnum():
        if token.isdigit():
            kind = 0
        elif token.islower():
            kind = 1
        elif token.isupper():
            kind = 2 if len(token) > 1 else 3
        elif token[0].isupper() and token[1:].islower():
            kind = 3
        else:
            kind = 4
        return kind * 4 + (len(token) > 2) + (len(token) > 5) + (len(token) > 9)
    return 24 + zlib.crc32(token.encode()) % 1000


class Features:
    """Turns texts into sorted arrays of distinct feature numbers; remembers a bounded number of tokens."""

    def __init__(self):
        self.known: dict[str, int] = {}

    def _pack(self, token: str) -> int:
        value = self.known[token] = zlib.crc32(b"t" + token.lower().encode()) % FEATURES << 10 | shape(token)
        return value

    def __call__(self, text: str | None) -> np.ndarray:
        tokens = _TOKEN.findall(text) if text else []
        if not tokens:
            return np.zeros(0, np.int32)
        if len(self.known) > REMEMBERED:
            self.known.clear()
        get, pack = self.known.get, self._pack
        packed = np.fromiter((v if (v := get(t)) is not None else pack(t) for t in tokens), np.int64, len(tokens))
        shapes = packed & 1023
        shapes[1:][packed[1:] == packed[:-1]] = _REPEAT
        one = shapes.astype(np.uint64)
        with np.errstate(over="ignore"):
            two = (one[:-1] << np.uint64(10) | one[1:]) + np.uint64(1 << 32)
            three = (one[:-2] << np.uint64(20) | one[1:-1] << np.uint64(10) | one[2:]) + np.uint64(1 << 33)
            runs = np.unique(np.concatenate([one, two, three]))
            hashed = (runs * _MIX) >> np.uint64(64 - 18)
        return np.unique(np.concatenate([packed >> 10, hashed.astype(np.int64)])).astype(np.int32)


@dataclass(frozen=True)
class Model:
    """Weight of each feature, already times its log-count ratio, and the logistic step from the margin."""

    weights: np.ndarray
    bias: float
    slope: float
    offset: float

    def probability(self, features: np.ndarray) -> float:
        margin = float(self.weights[features].sum()) + self.bias
        return float(1 / (1 + np.exp(-np.clip(self.slope * margin + self.offset, -60, 60))))


def log_count_ratios(counts: np.ndarray, rows: tuple[int, int]) -> np.ndarray:
    """Smoothed log ratio of the features' shares in the rows of class +1 and -1; 0 for features of too few rows.

    `counts` has the rows of each class (first +1) that hold a feature, `rows` those of the class.
    """
    shares = [(SMOOTH + c) / (SMOOTH * 2 + max(1, n)) for c, n in zip(counts, rows, strict=True)]
    return np.where(counts[0] + counts[1] >= LEAST, np.log(shares[0] / shares[1]), 0.0)


def class_counts(rows: list[np.ndarray], y: np.ndarray) -> np.ndarray:
    """(2, feature): in how many rows of class +1 and -1 each feature stands."""
    return np.stack([np.bincount(np.concatenate([np.zeros(0, np.int64), *(r for r, c in zip(rows, y, strict=True) if c == k)]).astype(np.int64), minlength=FEATURES) for k in (1, -1)])


def dual_descent(rows: list[np.ndarray], y: np.ndarray, scale: np.ndarray, *, price: float = PRICE, rounds: int = ROUNDS, seed: int = 5) -> tuple[np.ndarray, float]:
    """Weights and bias that minimise the hinge loss of rows of scaled indicators, one dual variable at a time.

    The rarer class has a price that makes up for its number.
    """
    rng, weights, bias = np.random.default_rng(seed), np.zeros(FEATURES), 0.0
    cost = {k: price * len(y) / (2 * max(1, (y == k).sum())) for k in (1, -1)}
    values = [scale[r] for r in rows]
    norms = [float(v @ v) + 1.0 for v in values]
    dual = np.zeros(len(y))
    for _ in range(rounds):
        moved = 0.0
        for i in rng.permutation(len(y)):
            slope = y[i] * (float(weights[rows[i]] @ values[i]) + bias) - 1
            new = min(max(dual[i] - slope / norms[i], 0.0), cost[y[i]])
            if (d := (new - dual[i]) * y[i]) != 0:
                weights[rows[i]] += d * values[i]
                bias += d
                moved = max(moved, abs(d))
                dual[i] = new
        if moved < 1e-4 * price:
            break
    return weights * scale, bias


def calibrate(margins: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and offset of a logistic curve through margins, with targets a little inside 0 and 1."""
    up, down = (y == 1).sum(), (y == -1).sum()
    target = np.where(y == 1, (up + 1) / (up + 2), 1 / (down + 2))
    design, w = np.stack([margins, np.ones_like(margins)]), np.array([1.0, 0.0])
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(w @ design, -30, 30)))
        hessian = (design * np.maximum(p * (1 - p), 1e-6)) @ design.T + 1e-3 * np.eye(2)
        step = np.linalg.solve(hessian, design @ (target - p) - 1e-3 * w)
        w = w + step * min(1.0, 3 / max(1e-9, np.abs(step).max()))
    return float(max(w[0], 1e-3)), float(w[1])


def fit_rows(rows: list[np.ndarray], labels: np.ndarray, counts: np.ndarray | None = None, sizes: tuple[int, int] | None = None) -> Model:
    """Fit on rows of features in a fixed order; every fifth row only sets the logistic step.

    `counts` and `sizes`, as in `log_count_ratios`, are those of all learning rows where `rows` are a sample of them.
    """
    y = np.where(labels > 0, 1, -1)
    if len(set(y.tolist())) < 2:
        share = (labels.sum() + 1) / (len(labels) + 2)
        return Model(np.zeros(FEATURES), 0.0, 1.0, float(np.log(share / (1 - share))))
    own = np.arange(len(y)) % 5 != 4
    if len(set(y[own].tolist())) < 2 or len(set(y[~own].tolist())) < 2:
        own = np.ones(len(y), bool)
    train = [r for r, k in zip(rows, own, strict=True) if k]
    if counts is None:
        counts, sizes = class_counts(train, y[own]), (int((y[own] == 1).sum()), int((y[own] == -1).sum()))
    weights, bias = dual_descent(train, y[own], log_count_ratios(counts, sizes))
    rest = ~own if not own.all() else own
    margins = np.array([weights[r].sum() + bias for r, k in zip(rows, rest, strict=True) if k])
    return Model(weights, bias, *calibrate(margins, y[rest]))


def features(df: DataFrame, *, carry: list[str], text_column: str = "text") -> DataFrame:
    """The columns `carry` and the features of each whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        extract = Features()
        for batch in batches:
            values = [extract(t.as_py()) for t in batch.column(0)]
            offsets = np.r_[0, np.cumsum([len(v) for v in values], dtype=np.int64)].astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate([np.zeros(0, np.int32), *values])))
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], lists], [*carry, "features"])

    kinds = ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in carry)
    return df.select(df[text_column].alias("_text"), *carry).mapInArrow(run, f"{kinds}, features array<int>")


def fit(df: DataFrame, labels: DataFrame, learn_from: Column, *, label: str = "quality", id_column: str = "doc_id", text_column: str = "text", bound: int = LABELLED, entries: int = ENTRIES) -> Model:
    """Fit on at most about `bound` labelled rows for which `learn_from` (over the column `id`) holds.

    Executors turn whole texts into features. The driver gets rows of about `entries` features together (four bytes each),
    all of them or, where they are longer, a part picked by a hash of the id; then the counts behind the ratios are taken by
    the executors over all rows, and the driver gets those of at most 2**18 features. Without labelled rows of both classes
    every text gets the smoothed share of label 1.
    """
    labelled = labelled_rows(df, labels, label, learn_from, id_column=id_column, text_column=text_column, bound=bound)
    rows = written(features(labelled, carry=["id", "label"]), "features")
    facts = rows.agg(F.sum(F.size("features").cast("long")).alias("entries"), F.sum("label").alias("good"), F.count("*").alias("n")).first()
    share, counts, sizes = entries / max(1, facts["entries"] or 0), None, None
    if share < 1:
        each = rows.select("label", F.explode("features").alias("f")).groupBy("f").agg(F.sum("label").alias("good"), F.count("*").alias("n")).collect()
        counts, sizes = np.zeros((2, FEATURES), np.int64), (facts["good"], facts["n"] - facts["good"])
        for r in each:
            counts[:, r["f"]] = r["good"], r["n"] - r["good"]
        rows = rows.where(F.pmod(F.xxhash64("id", F.lit("sample")), F.lit(1 << 30)) < F.lit(int(share * (1 << 30))))
    got = rows.orderBy(F.xxhash64("id"), "id", F.xxhash64("features")).select("label", "features").toArrow()
    lists = got.column("features").combine_chunks()
    starts, values = lists.offsets.to_numpy(), lists.values.to_numpy()
    return fit_rows([values[a:b] for a, b in zip(starts[:-1], starts[1:], strict=True)] if len(lists) else [], got.column("label").to_numpy().astype(np.int64), counts, sizes)


def score(df: DataFrame, model: Model, *, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """(id, score, predicted): probability that each whole text is good; 1 from a half on.

    A null or empty text has no feature and gets the probability of the bias. Other columns are dropped.
    """
    kind = df.schema[id_column].dataType.simpleString()
    model = Model(model.weights.astype(np.float32), model.bias, model.slope, model.offset)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        extract = Features()
        for batch in batches:
            scores = [model.probability(extract(t.as_py())) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64()), pa.array([int(s >= 0.5) for s in scores], pa.int32())], ["id", "score", "predicted"])

    rows = df.select(df[id_column].alias("id"), df[text_column].alias("text"))
    return rows.mapInArrow(run, f"id {kind}, score double, predicted int").withColumnRenamed("id", id_column)
