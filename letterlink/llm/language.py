"""Language identification by a bidirectional gated recurrent network over bytes, written and trained in numpy.

The network reads the UTF-8 bytes of a text in both directions, gives every position a distribution over languages, and
pools these into one for the document. Training is backpropagation through time over windows of labelled documents, on the
driver; the weights are a few thousand numbers, and executors label whole texts, many windows side by side.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from letterlink.llm.common import bounded_chunks, with_batch_columns

UNKNOWN = "und"
HIDDEN = 8
#: Bytes that a window labels, and bytes that each direction reads before it.
CORE, RUN_UP = 192, 16
#: Windows side by side, and characters of text prepared at a time; they only bound memory.
SIDE_BY_SIDE, CHUNK = 4096, 1 << 20
#: Bounds of the training sample: documents of a language, slices of a document, characters of a slice, bytes of a window.
DOCUMENTS, SLICES, SLICE, WINDOW = 600, 6, 96, 48
STEPS, BATCH, RATE = 260, 256, 0.03
_LETTER = re.compile(r"[^\W\d_]")


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * np.tanh(0.5 * x) + 0.5


class Direction:
    """One gated recurrent layer over byte columns; gates in the order reset, update, candidate."""

    def __init__(self, hidden: int, rng: np.random.Generator):
        self.hidden = hidden
        self.weights = {"byte": rng.normal(0, 0.3, (3 * hidden, 256)).astype(np.float32), "state": rng.normal(0, 0.6 / np.sqrt(hidden), (3 * hidden, hidden)).astype(np.float32)}

    def states(self, columns: np.ndarray) -> tuple[np.ndarray, list]:
        """States (time, hidden, batch) over bytes (time, batch), and what the way back needs."""
        h, n = self.hidden, columns.shape[1]
        state, out, kept = np.zeros((h, n), np.float32), [], []
        for x in columns:
            a, u = self.weights["byte"][:, x], self.weights["state"] @ state
            reset, update = _sigmoid(a[:h] + u[:h]), _sigmoid(a[h : 2 * h] + u[h : 2 * h])
            new = np.tanh(a[2 * h :] + reset * u[2 * h :])
            kept.append((x, state, reset, update, new, u[2 * h :]))
            state = new + update * (state - new)
            out.append(state)
        return np.stack(out), kept

    def gradients(self, kept: list, above: np.ndarray) -> dict[str, np.ndarray]:
        """Gradients of the weights from those of the states, by backpropagation through time."""
        h = self.hidden
        total = {k: np.zeros_like(v) for k, v in self.weights.items()}
        carried = np.zeros(above.shape[1:], np.float32)
        hot = np.eye(256, dtype=np.float32)
        for (x, before, reset, update, new, inner), own in zip(reversed(kept), above[::-1], strict=True):
            d = carried + own
            d_new = d * (1 - update) * (1 - new * new)
            d_reset = d_new * inner * reset * (1 - reset)
            d_update = d * (before - new) * update * (1 - update)
            total["byte"] += np.concatenate([d_reset, d_update, d_new]) @ hot[x]
            through = np.concatenate([d_reset, d_update, d_new * reset])
            total["state"] += through @ before.T
            carried = d * update + self.weights["state"].T @ through
        return total


@dataclass
class Network:
    """Two directions and a softmax at every position."""

    languages: list[str]
    hidden: int = HIDDEN
    seed: int = 11
    parts: dict[str, np.ndarray] = field(default_factory=dict)

    def __post_init__(self):
        rng = np.random.default_rng(self.seed)
        self.ahead, self.back = Direction(self.hidden, rng), Direction(self.hidden, rng)
        self.out = {"ahead": rng.normal(0, 0.3, (len(self.languages), self.hidden)).astype(np.float32), "back": rng.normal(0, 0.3, (len(self.languages), self.hidden)).astype(np.float32), "bias": np.zeros((len(self.languages), 1), np.float32)}

    def train(self, windows: np.ndarray, classes: np.ndarray, *, steps: int = STEPS, batch: int = BATCH, rate: float = RATE) -> list[float]:
        """Fit to windows (count, time) of bytes and the language of each; the losses of all steps."""
        rng = np.random.default_rng(self.seed + 1)
        members = [np.flatnonzero(classes == c) for c in range(len(self.languages))]
        named = [("ahead", self.ahead.weights), ("back", self.back.weights), ("out", self.out)]
        first = {(g, k): np.zeros_like(v) for g, w in named for k, v in w.items()}
        second = {k: np.zeros_like(v) for k, v in first.items()}
        losses = []
        for step in range(1, steps + 1):
            of = rng.integers(0, len(members), batch)
            pick = np.array([members[c][rng.integers(len(members[c]))] for c in of])
            columns = windows[pick].T
            a, a_kept = self.ahead.states(columns)
            b, b_kept = self.back.states(columns[::-1])
            b = b[::-1]
            logits = self.out["ahead"] @ a + self.out["back"] @ b + self.out["bias"]
            odds = np.exp(logits - logits.max(axis=1, keepdims=True))
            odds /= odds.sum(axis=1, keepdims=True)
            at = (slice(None), of, np.arange(batch))
            losses.append(float(-np.log(odds[at] + 1e-9).mean()))
            odds[at] -= 1
            odds /= odds.shape[0] * batch
            grown = {("out", "ahead"): np.einsum("tcb,thb->ch", odds, a), ("out", "back"): np.einsum("tcb,thb->ch", odds, b), ("out", "bias"): odds.sum(axis=(0, 2))[:, None]}
            grown |= {("ahead", k): v for k, v in self.ahead.gradients(a_kept, self.out["ahead"].T @ odds).items()}
            grown |= {("back", k): v for k, v in self.back.gradients(b_kept, (self.out["back"].T @ odds)[::-1]).items()}
            size = np.sqrt(sum(float((g * g).sum()) for g in grown.values()))
            now = rate * min(1.0, 2.0 * (1 - (step - 1) / steps)) / max(1.0, size)
            for g, w in named:
                for k in w:
                    d = grown[g, k]
                    first[g, k] = 0.9 * first[g, k] + 0.1 * d
                    second[g, k] = 0.99 * second[g, k] + 0.01 * d * d
                    w[k] -= (now * (first[g, k] / (1 - 0.9**step)) / (np.sqrt(second[g, k] / (1 - 0.99**step)) + 1e-6)).astype(np.float32)
        return losses

    def scorer(self) -> Scorer:
        return Scorer(self)


class Scorer:
    """Labels positions of many texts at once; windows are sorted by length, so that short ones cost less.

    Texts lie in one buffer with `RUN_UP` null bytes around each. The table's column for this byte is zero, which leaves a
    zero state as it is, so that a direction enters a text with the state it had in training.
    """

    def __init__(self, net: Network):
        h = net.hidden
        half = np.r_[np.full(2 * h, 0.5), np.ones(h)].astype(np.float32)[:, None]  # a sigmoid is a tanh of half the sum
        self.languages, self.hidden, self.bias, self.ways = net.languages, h, net.out["bias"], []
        for way, name in ((net.ahead, "ahead"), (net.back, "back")):
            table = np.ascontiguousarray(way.weights["byte"] * half)
            table[:, 0] = 0
            self.ways.append((table, np.ascontiguousarray(way.weights["state"] * half), net.out[name]))

    @staticmethod
    def buffer(coded: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Bytes of all texts with null bytes around each, and where each text begins and ends."""
        gap = bytes(RUN_UP)
        sizes = np.fromiter(map(len, coded), np.int64, len(coded))
        raw = np.frombuffer(gap + gap.join(coded) + gap, np.uint8)
        end = np.cumsum(sizes + RUN_UP)
        return raw, end - sizes, end

    def _step(self, table: np.ndarray, state: np.ndarray, at: np.ndarray, now: np.ndarray, room: tuple[np.ndarray, np.ndarray]) -> None:
        h, n = self.hidden, len(at)
        x, u = room[0][:, :n], room[1][:, :n]
        np.take(table, at, axis=1, out=x, mode="clip") if x.flags.c_contiguous else np.copyto(x, table[:, at])
        np.matmul(state, now, out=u)
        gates = x[: 2 * h]
        gates += u[: 2 * h]
        np.tanh(gates, out=gates)
        gates *= 0.5
        gates += 0.5
        new = u[2 * h :]
        new *= gates[:h]
        new += x[2 * h :]
        np.tanh(new, out=new)
        now -= new
        now *= gates[h:]
        now += new

    def positions(self, raw: np.ndarray, first: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Distributions (place, language, window) of windows of the buffer, which come longest first.

        Places past the end of a window hold no meaning.
        """
        n, longest = len(first), int(size[0])
        logits = np.empty((longest, len(self.languages), n), np.float32)
        logits[:] = self.bias
        room = (np.empty((3 * self.hidden, n), np.float32), np.empty((3 * self.hidden, n), np.float32))
        for (table, state, out), places in zip(self.ways, (range(-RUN_UP, longest), range(longest - 1 + RUN_UP, -1, -1)), strict=True):
            now = np.zeros((self.hidden, n), np.float32)
            for p in places:
                # ahead, a window ends with its core; back, it begins with the bytes after it
                active = int(np.searchsorted(-size, -(p if places.step > 0 else p - RUN_UP), "left"))
                if not active:
                    continue
                view = now[:, :active]
                self._step(table, state, raw[first[:active] + p], view, room)
                if 0 <= p < longest:
                    logits[p, :, :active] += out @ view
        logits -= logits.max(axis=1, keepdims=True)
        np.exp(logits, out=logits)
        logits /= logits.sum(axis=1, keepdims=True)
        return logits

    def label(self, text: str) -> np.ndarray:
        """Distribution over languages at every byte of a text, (bytes, language)."""
        raw, begin, end = self.buffer([text.encode()])
        first = np.arange(begin[0], end[0], CORE)
        size = np.minimum(CORE, end[0] - first)
        if not len(first):
            return np.zeros((0, len(self.languages)), np.float32)
        odds = self.positions(raw, first, size)
        return np.concatenate([odds[:n, :, k] for k, n in enumerate(size)])

    def pool(self, texts: list[str]) -> np.ndarray:
        """Mean of the distributions at all bytes of each text, (text, language); zeros for an empty text."""
        raw, begin, stop = self.buffer([t.encode() for t in texts])
        counts = -(-(stop - begin) // CORE)
        owner = np.repeat(np.arange(len(texts)), counts)
        first = begin[owner] + (np.arange(len(owner)) - np.repeat(np.cumsum(counts) - counts, counts)) * CORE
        size = np.minimum(CORE, stop[owner] - first)
        order = np.argsort(-size, kind="stable")
        sums = np.zeros((len(texts), len(self.languages)))
        for k in range(0, len(order), SIDE_BY_SIDE):
            w = order[k : k + SIDE_BY_SIDE]
            odds = self.positions(raw, first[w], size[w])
            if size[w[-1]] < len(odds):
                odds *= (np.arange(len(odds))[:, None] < size[w])[:, None, :]
            np.add.at(sums, owner[w], odds.sum(axis=0).T)
        return sums / np.maximum(stop - begin, 1)[:, None]


def training_windows(df: DataFrame, *, text_column: str = "text", label_column: str = "lang", documents: int = DOCUMENTS) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Languages, byte windows and their classes, from a bounded sample of labelled rows.

    Of the distinct texts of each language about `documents` are picked by a hash, all of them if there are fewer, so that
    copies weigh once and each language has one at least. Each gives `SLICES` slices at places that the hash fixes, and a
    slice two windows, of its first and its last bytes. Rows without a label or a letter are left out. The driver gets one
    row for each language and about documents * SLICES slices of it.
    """
    labelled = df.select(F.col(text_column).alias("text"), F.col(label_column).alias("label"), F.xxhash64(F.col(text_column)).alias("hash")).where(F.col("label").isNotNull() & F.col("text").rlike(r"\p{L}"))
    found = sorted((r["label"], r["n"]) for r in labelled.groupBy("label").agg(F.approx_count_distinct("hash").alias("n")).collect())
    if not found:
        return [], np.zeros((0, WINDOW), np.uint8), np.zeros(0, np.int64)
    least: Column = F.lit(0.0)
    for label, n in found:
        # far below the bound the estimate may be off by as much as it likes: all texts are taken
        least = F.when(F.col("label") == label, F.lit(1.0 if n <= documents / 2 else documents / n)).otherwise(least)
    unit = F.pmod("hash", F.lit(1 << 30)) / F.lit(float(1 << 30))
    picked = labelled.where(unit < least).groupBy("label", "hash").agg(F.min("text").alias("text"))
    room = F.greatest(F.length("text") - SLICE, F.lit(0)) + 1
    slices = picked.select("label", "hash", F.posexplode(F.array(*(F.substring(F.col("text"), 1 + F.pmod(F.xxhash64("text", F.lit(k)), room).cast("int"), F.lit(SLICE)) for k in range(SLICES)))).alias("k", "slice"))
    rows = sorted((r["label"], r["hash"], r["k"], r["slice"]) for r in slices.collect())
    names = sorted({label for label, _, _, _ in rows})
    number = {label: c for c, label in enumerate(names)}
    windows, classes = [], []
    for label, _, _, text in rows:
        raw = np.frombuffer(text.encode(), np.uint8)
        for part in (raw[:WINDOW], raw[-WINDOW:]):
            windows.append(np.resize(part, WINDOW))
            classes.append(number[label])
    return names, np.array(windows, np.uint8).reshape(len(windows), WINDOW), np.array(classes, np.int64)


def fit(df: DataFrame, *, text_column: str = "text", label_column: str = "lang", steps: int = STEPS) -> Network:
    """Train on the labelled rows of `df`; without any, the network knows no language, with one label it knows that one."""
    names, windows, classes = training_windows(df, text_column=text_column, label_column=label_column)
    net = Network(names)
    if len(names) > 1:
        net.train(windows, classes, steps=steps)
    return net


def annotate(df: DataFrame, net: Network, *, text_column: str = "text", names: tuple[str, str] = ("lang_pred", "lang_score")) -> DataFrame:
    """All columns of `df`, and two more: the language of each whole text and its pooled share.

    `names` are those of the new columns; columns of `df` that have them are replaced. A null text, or one without a letter, gives `und` and 0; so does every text if the network knows no language.
    """

    def make():
        scorer = net.scorer()

        def work(texts: list[str | None]) -> list[pa.Array]:
            found, scores = [UNKNOWN] * len(texts), np.zeros(len(texts))
            some = [i for i, t in enumerate(texts) if t and _LETTER.search(t)] if net.languages else []
            kept = [texts[i] for i in some]
            for a, b in bounded_chunks(kept, CHUNK):
                odds = scorer.pool(kept[a:b])
                for i, c, s in zip(some[a:b], odds.argmax(axis=1).tolist(), odds.max(axis=1).tolist(), strict=True):
                    found[i], scores[i] = net.languages[c], min(1.0, s)
            return [pa.array(found, pa.string()), pa.array(scores)]

        return work

    return with_batch_columns(df, text_column, {names[0]: "string", names[1]: "double"}, make)


def identify(df: DataFrame, net: Network, *, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """(id, lang_pred, score) as in `annotate`; other columns are dropped, each row gives one row."""
    found = annotate(df.select(F.col(id_column).alias("_id"), F.col(text_column).alias("_text")), net, text_column="_text")
    return found.select(F.col("_id").alias(id_column), "lang_pred", F.col("lang_score").alias("score"))
