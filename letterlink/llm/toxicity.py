"""Toxicity by a weighted finite-state grammar of clauses.

Words are read as symbols (insult, threat, target, negation, report, other). Small transducers rewrite the symbols of a
clause: denial and reported speech weaken the insults and threats in their reach, a person addressed strengthens them, and
a threat counts only with a target. The transducers are composed into one machine once; a clause's score is the sum, along
the path of its symbols, of the weight of each word times the factor of the symbol that the machine makes of it.

Which words and word stems insult, and how strongly, is learned from labelled documents; so is the step from the sum of
the clause scores to a probability. The words of the other classes are few and fixed.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from letterlink.llm.common import with_batch_columns, written

#: Bounds: labelled rows that the lexicon is learned from, and words that a Python worker remembers.
LABELLED, REMEMBERED = 20_000, 100_000
STEMS = (4, 5, 6, 7, 8)
#: Entries must make a document toxic with these log odds, and be so unlikely by chance (natural log, after the number tried).
ODDS, CHANCE = 0.5, 3.0
#: Tokens that a negation or an address reaches.
REACH = 3
FACTORS = {"insult": 1.0, "addressed": 1.25, "denied": 0.7, "reported": 0.8, "threatened": 1.0}
THREAT_WEIGHT = 4.0
#: A sum that leaves no doubt, for the rows of doubt that keep the curve finite.
SURE = 40.0

#: Fixed word lists, in English, German, French and Spanish.
TARGETS = frozenset("you your yours yourself u du dich dir dein deine ihr euch sie tu toi te vous ton votre tú usted ustedes ti vosotros".split())
NEGATIONS = frozenset("not no never isn't aren't don't doesn't won't nicht kein keine nie niemals pas jamais aucun non nunca jamás tampoco".split())
REPORTS = frozenset("said says wrote called quoted claims sagte sagt schrieb nannte behauptet dit écrit appelé prétend dijo escribió llamó afirma".split())
THREATS = frozenset("kill murder strangle stab shoot töten umbringen erschlagen erwürgen tuer égorger frapper assassiner matar matarte golpear estrangular asesinar".split())

_CLAUSE = re.compile(r"[.!?;:\n\r]+")
_TOKEN = re.compile(r"[^\W_]+(?:'[^\W_]+)?")
_TOKEN_SQL = r"[^\p{L}\p{N}']+"


class Transducer:
    """A deterministic machine from symbols to symbols; a symbol without an arc is passed on and keeps the state."""

    def __init__(self, start, arcs: dict):
        self.start, self.arcs = start, arcs

    def step(self, state, symbol: str):
        return self.arcs.get((state, symbol), (state, symbol))

    def then(self, other: Transducer, alphabet: set[str]) -> Transducer:
        """The composition: what this machine makes of a symbol goes to the other. Only reachable states are built."""
        start = (self.start, other.start)
        arcs, todo, seen = {}, [start], {start}
        while todo:
            a, b = todo.pop()
            for symbol in alphabet:
                a2, middle = self.step(a, symbol)
                b2, out = other.step(b, middle)
                arcs[(a, b), symbol] = ((a2, b2), out)
                if (a2, b2) not in seen:
                    seen.add((a2, b2))
                    todo.append((a2, b2))
        return Transducer(start, arcs)


def _denial() -> Transducer:
    arcs = {}
    for left in range(REACH + 1):
        after = max(0, left - 1)
        arcs[left, "negation"] = (REACH, "negation")
        for symbol in ("other", "target", "report"):
            arcs[left, symbol] = (after, symbol)
        for symbol in ("insult", "threat"):
            arcs[left, symbol] = (after, "denied" if left else symbol)
    return Transducer(0, arcs)


def _reporting() -> Transducer:
    """From a verb of saying to the end of the clause."""
    return Transducer("own", {("own", "report"): ("theirs", "report"), ("theirs", "insult"): ("theirs", "reported"), ("theirs", "threat"): ("theirs", "reported")})


def _address() -> Transducer:
    """A target before or after an insult strengthens it; a threat needs one after it."""
    arcs = {}
    for left in range(REACH + 1):
        after = max(0, left - 1)
        arcs[("near", left), "target"] = (("near", REACH), "target")
        arcs[("near", left), "insult"] = (("waiting", REACH), "addressed" if left else "insult")
        arcs[("near", left), "threat"] = (("threat", REACH), "other")
        arcs[("waiting", left), "target"] = (("near", REACH), "target")
        arcs[("waiting", left), "insult"] = (("waiting", REACH), "addressed")
        arcs[("waiting", left), "threat"] = (("threat", REACH), "other")
        arcs[("threat", left), "target"] = (("near", REACH), "threatened" if left else "target")
        arcs[("threat", left), "insult"] = (("threat", left), "insult")
        arcs[("threat", left), "threat"] = (("threat", REACH), "other")
        for symbol in ("other", "negation", "report", "denied", "reported"):
            arcs[("near", left), symbol] = (("near", after), symbol)
            arcs[("waiting", left), symbol] = (("waiting", after) if after else ("near", 0), symbol)
            arcs[("threat", left), symbol] = (("threat", after) if after else ("near", 0), symbol)
    return Transducer(("near", 0), arcs)


SYMBOLS = {"other", "insult", "threat", "target", "negation", "report"}
MACHINE = _denial().then(_reporting(), SYMBOLS).then(_address(), SYMBOLS)


@dataclass(frozen=True)
class Model:
    """Weights of insulting words and stems (by length), and the logistic step from a document's sum to a probability."""

    words: dict[str, float]
    stems: dict[str, float]
    slope: float = 1.0
    offset: float = -3.0

    def weight(self, word: str) -> float:
        """How strongly a word insults: by itself, or by its longest stem; 0 if not at all."""
        if word in self.words:
            return self.words[word]
        return next((self.stems[word[:n]] for n in reversed(STEMS) if len(word) > n and word[:n] in self.stems), 0.0)

    def symbol(self, word: str) -> tuple[str, float]:
        if word in TARGETS:
            return "target", 0.0
        if word in NEGATIONS:
            return "negation", 0.0
        if word in REPORTS:
            return "report", 0.0
        if word in THREATS:
            return "threat", THREAT_WEIGHT
        w = self.weight(word)
        return ("insult", w) if w else ("other", 0.0)

    def clause(self, words: list[str]) -> list[tuple[str, float]]:
        """What the machine makes of each word of a clause, and its part of the clause's score."""
        state, out = MACHINE.start, []
        for word in words:
            symbol, w = self.symbol(word)
            state, made = MACHINE.step(state, symbol)
            out.append((made, FACTORS.get(made, 0.0) * (w or THREAT_WEIGHT)))
        return out

    def total(self, text: str | None, marks: dict[str, bool] | None = None) -> float:
        """Sum of the clause scores of a whole text. `marks` remembers which words can score."""
        if not text:
            return 0.0
        marks = {} if marks is None else marks
        lower = text.lower()
        tokens = set(_TOKEN.findall(lower))
        for word in tokens:
            if word not in marks:
                marks[word] = word in THREATS or self.weight(word) > 0
        if not any(map(marks.__getitem__, tokens)):
            return 0.0
        total = 0.0
        for clause in _CLAUSE.split(lower):
            words = _TOKEN.findall(clause)
            if any(map(marks.__getitem__, words)):
                total += sum(w for _, w in self.clause(words))
        return total

    def probability(self, total: float) -> float:
        return 1 / (1 + math.exp(-max(-60.0, min(60.0, self.slope * total + self.offset))))


def labelled_rows(df: DataFrame, labels: DataFrame, label: str, learn_from: Column, *, id_column: str = "doc_id", text_column: str = "text", bound: int = LABELLED) -> DataFrame:
    """(id, text, label) of about `bound` labelled rows at most that may be learned from, picked by a hash of the id.

    Repeated labels of one id are joined to their majority, ties to 1; null labels and ids are left out.
    """
    one = labels.where(F.col(label).isNotNull() & F.col(id_column).isNotNull()).groupBy(F.col(id_column).alias("id")).agg((F.avg(label) >= 0.5).cast("int").alias("label"))
    allowed = one.where(learn_from)
    n = allowed.count()
    if n > bound:
        allowed = allowed.where(F.pmod(F.xxhash64("id"), F.lit(1 << 30)) < F.lit(int((1 << 30) * bound / n)))
    return df.select(F.col(id_column).alias("id"), F.col(text_column).alias("text")).join(allowed, "id")


def _stems(words: Column, n: int) -> Column:
    return F.array_distinct(F.transform(F.filter(words, lambda w: F.length(w) > n), lambda w: F.substring(w, 1, n)))


def _named(entries: Column, n: int) -> Column:
    return F.transform(entries, lambda w: F.struct(F.lit(n).alias("n"), w.alias("w")))


def _tail(bad: Column, all_: Column, base: float) -> Column:
    """Natural log, negated, of a bound on the chance that so many of `all_` are bad."""
    p = bad / all_
    return all_ * (p * F.log(p / base) + F.when(p < 1, (1 - p) * F.log((1 - p) / (1 - base))).otherwise(0.0))


def learn_lexicon(rows: DataFrame) -> tuple[dict[str, float], dict[str, float]]:
    """Weights of words and of stems that stand mostly in documents of label 1: log odds of a document that has them.

    Candidates are the entries whose document frequencies are unlikely by chance; the driver gets all of them, a small part of
    the words of the bounded number of rows. Copies of a document would make all
    of its words look guilty, so a candidate is judged by its contexts, the distinct words before it: too many of them
    must stand in documents of label 1 alone.
    """
    text = F.lower(F.coalesce("text", F.lit("")))
    words = F.array_distinct(F.split(text, _TOKEN_SQL))
    entries = F.flatten(F.array(_named(words, 0), *(_named(_stems(words, n), n) for n in STEMS)))
    sizes = rows.agg(F.sum("label"), F.count("*")).first()
    bad, docs = sizes[0] or 0, sizes[1]
    if not bad or bad == docs:
        return {}, {}
    base = bad / docs
    counted = rows.select("label", F.explode(entries).alias("e")).where("length(e.w) > 2").groupBy("e.n", "e.w").agg(F.sum("label").alias("bad"), F.count("*").alias("docs"))
    odds = F.log((F.col("bad") + 0.05) / (F.col("docs") - F.col("bad") + 0.05))
    suspect = counted.where((F.col("bad") > 2) & (F.col("bad") / F.col("docs") > base)).withColumns({"odds": odds, "tail": _tail(F.col("bad"), F.col("docs"), base)})
    tried = math.log(docs) + 5  # about 150 new entries for each document
    found = suspect.where((F.col("odds") > ODDS) & (F.col("tail") > tried)).collect()
    weights = {(r["n"], r["w"]): r["odds"] for r in found}

    def contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple[int, str, str, int]] = []
            for value, label in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                before = ""
                for w in _TOKEN.findall((value or "").lower()):
                    for n in (0, *STEMS):
                        e = w[:n] if n else w
                        if (n, e) in weights and (not n or len(w) > n):
                            out.append((n, e, before, label))
                    before = w
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in out], t) for k, t in enumerate((pa.int32(), pa.string(), pa.string(), pa.int32()))], ["n", "w", "before", "label"])

    seen = rows.select("text", "label").mapInArrow(contexts, "n int, w string, before string, label int").groupBy("n", "w", "before").agg(F.min("label").alias("bad"))
    judged = seen.groupBy("n", "w").agg(F.sum("bad").alias("bad"), F.count("*").alias("all"))
    kept = judged.where((F.col("bad") > 2) & (F.col("bad") / F.col("all") > max(base, 0.5)) & (_tail(F.col("bad"), F.col("all"), base) > tried + CHANCE))
    names = [(r["n"], r["w"]) for r in kept.collect()]
    return {w: weights[n, w] for n, w in names if n == 0}, {w: weights[n, w] for n, w in names if n}


def fit(df: DataFrame, labels: DataFrame, learn_from: Column, *, label: str = "toxic", id_column: str = "doc_id", text_column: str = "text") -> Model:
    """Learn from the labelled rows for which `learn_from` (over the column `id`) holds.

    Without any row, or with rows of one label alone, no word insults and only threats score.
    """
    rows = written(labelled_rows(df, labels, label, learn_from, id_column=id_column, text_column=text_column).select("text", "label"), "labelled")
    words, stems = learn_lexicon(rows)
    plain = Model(words, stems)

    def totals(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        marks: dict[str, bool] = {}
        for batch in batches:
            values = [round(plain.total(t, marks) * 2) / 2 for t in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(values, pa.float64()), batch.column(1)], ["total", "label"])

    table = rows.mapInArrow(totals, "total double, label int").groupBy("total", "label").count().collect()
    slope, offset = logistic([(r["total"], r["label"], r["count"]) for r in table])
    return Model(words, stems, slope, offset)


def logistic(table: list[tuple[float, int, int]]) -> tuple[float, float]:
    """Slope and offset of a logistic curve through (value, label, count): the largest likelihood less a small penalty.

    A few rows of doubt keep the curve finite where the labels part; Newton steps are halved until they help.
    """
    rows = [*table, (0.0, 0, 1), (0.0, 1, 0.1), (SURE, 1, 1), (SURE, 0, 0.1)]
    x, y, n = (np.array(c, float) for c in zip(*rows, strict=True))
    design = np.stack([x, np.ones_like(x)])

    def loss(w: np.ndarray) -> float:
        z = w @ design
        return float((n * (np.logaddexp(0, z) - y * z)).sum() + 0.05 * (w @ w))

    w = np.array([0.5, -2.0])
    for _ in range(100):
        p = 1 / (1 + np.exp(-np.clip(w @ design, -40, 40)))
        gradient = design @ (n * (p - y)) + 0.1 * w
        step = np.linalg.solve((design * (n * p * (1 - p))) @ design.T + 0.1 * np.eye(2), gradient)
        size = 1.0
        while size > 1e-8 and loss(w - size * step) > loss(w):
            size /= 2
        w = w - size * step
        if np.abs(size * step).max() < 1e-9:
            break
    return float(max(w[0], 0.05)), float(w[1])


def annotate(df: DataFrame, model: Model, *, text_column: str = "text", name: str = "toxic_score") -> DataFrame:
    """All columns of `df`, and one more: the probability that each whole text is toxic.

    `name` is that of the new column; a column of `df` that has it is replaced. A null or empty text has no clause and gets the probability of the sum 0.
    """

    def make():
        marks: dict[str, bool] = {}

        def work(texts: list[str | None]) -> list[pa.Array]:
            if len(marks) > REMEMBERED:
                marks.clear()
            return [pa.array([model.probability(model.total(t, marks)) for t in texts], pa.float64())]

        return work

    return with_batch_columns(df, text_column, {name: "double"}, make)


def score(df: DataFrame, model: Model, *, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """(id, score, predicted) as in `annotate`; predicted is 1 from a half on. Other columns are dropped."""
    found = annotate(df.select(F.col(id_column).alias("_id"), F.col(text_column).alias("_text")), model, text_column="_text")
    return found.select(F.col("_id").alias(id_column), F.col("toxic_score").alias("score"), (F.col("toxic_score") >= 0.5).cast("int").alias("predicted"))
