"""Counts, association, scores and runs against hand-computed fixtures, brute force and their invariants."""

import math
import random
from collections import Counter
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from letterlink.config import LinkConfig
from letterlink.operators import extract
from letterlink.operators.model import CooccurrenceModel, is_small
from letterlink.operators.pairs import count_all, count_letters, count_pairs, merge_counts
from letterlink.operators.score import rounded, score_arrays
from letterlink.sources.text import bare, chunk, letter_type, to_letters, to_sentences

C3 = LinkConfig(d_max=3)
KEYS = ["k"]


def frame(spark, texts, config=LinkConfig()):
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "k long, sentence string").withColumn("bare", bare(F.col("sentence"), config))
    return to_letters(df, config)


def brute(train, test, config):
    """The double sum over distances and positions, in plain Python."""
    uni = Counter(c for s in train for c in s)
    pairs = {d: Counter((s[j], s[j + d]) for s in train for j in range(len(s) - d)) for d in range(1, config.d_max + 1)}
    total = sum(uni.values())

    def mi(x, y, d):
        n = pairs[d][x, y]
        if not n:
            return config.floor if config.unseen == "floor" else 0.0
        whole = sum(pairs[d].values()) if config.pair_norm == "pairs" else total
        return math.log2(n / whole / (uni[x] / total * uni[y] / total))

    out = []
    for s in test:
        out.append([sum(mi(s[j], s[j + d], d) * config.damping(d) for d in range(1, config.d_max + 1) for j in range(i - d + 1, i + 1) if 0 <= j and j + d < len(s)) for i in range(len(s) - 1)])
    return out


def collected(scores):
    out = {}
    for r in scores.orderBy("k", "gap").collect():
        out.setdefault(r["k"], []).append(r["score"])
    return out


def test_counts_of_the_small_corpus(spark):
    letters = frame(spark, ["abab", "abc", "cab"], C3)
    got = {(r["d"], r["x"], r["y"]): r["n"] for r in count_all(letters, C3).collect()}
    assert {k[1]: v for k, v in got.items() if k[0] == 0} == {"a": 4, "b": 4, "c": 2}
    assert {k[1] + k[2]: v for k, v in got.items() if k[0] == 1} == {"ab": 4, "ba": 1, "bc": 1, "ca": 1}
    assert {k[1] + k[2]: v for k, v in got.items() if k[0] == 2} == {"aa": 1, "bb": 1, "ac": 1, "cb": 1}
    assert {k[1] + k[2]: v for k, v in got.items() if k[0] == 3} == {"ab": 1}


def test_association_of_the_small_corpus(spark):
    mi = {(r["d"], r["x"] + r["y"]): round(r["mi"], 6) for r in CooccurrenceModel.build(frame(spark, ["abab", "abc", "cab"], C3), C3).mi().collect()}
    assert mi == {(1, "ab"): 1.836501, (1, "ba"): -0.163499, (1, "bc"): 0.836501, (1, "ca"): 0.836501, (2, "aa"): 0.643856, (2, "ac"): 1.643856, (2, "bb"): 0.643856, (2, "cb"): 1.643856, (3, "ab"): 2.643856}


@pytest.mark.parametrize("plan", ["wide", "long", "arrow"])
def test_scores_of_the_small_corpus(spark, plan):
    model = CooccurrenceModel.build(frame(spark, ["abab", "abc", "cab"], C3), C3)
    got = collected(rounded(model.score(frame(spark, ["abc", "abab", "cabab", "bca", "a"], C3), KEYS, plan=plan)))
    assert got == {0: [2.247465, 1.247465], 1: [2.291227, 0.452191, 2.291227], 2: [1.247465, 2.702191, 0.452191, 2.291227], 3: [0.836501, 0.836501]}


@pytest.mark.parametrize("config", [LinkConfig(), LinkConfig(d_max=1), LinkConfig(weight="uniform"), LinkConfig(pair_norm="letters"), LinkConfig(unseen="floor"), LinkConfig(d_max=7, weight="inverse")])
def test_plans_agree_with_brute_force(spark, config):
    rng = random.Random(4)
    train = ["".join(rng.choices("abcdé😀", k=rng.randint(1, 30))) for _ in range(40)]
    test = ["".join(rng.choices("abcdéz", k=rng.randint(1, 25))) for _ in range(25)]
    want = {i: s for i, s in enumerate(brute(train, test, config)) if s}
    model = CooccurrenceModel.build(frame(spark, train), config)
    for plan, small in (("wide", True), ("wide", False), ("long", True), ("arrow", True), ("arrow", False)):
        got = collected(model.score(frame(spark, test), KEYS, plan=plan, small=small))
        assert got.keys() == want.keys()
        for k in want:
            assert got[k] == pytest.approx(want[k], abs=1e-9)


def test_additive_plans_agree(spark):
    config = LinkConfig(unseen="additive")
    model = CooccurrenceModel.build(frame(spark, ["abcab", "cba"]), config)
    test = frame(spark, ["accb", "bz"])
    wide, long = (collected(model.score(test, KEYS, plan=p)) for p in ("wide", "long"))
    assert all(wide[k] == pytest.approx(long[k]) for k in wide)
    assert wide[1][0] == 0.0  # a letter that no model has seen adds nothing


def test_padding_scores_inner_gaps_only(spark):
    config = LinkConfig(boundary="pad")
    letters = frame(spark, ["ab", "ab", "cd"], config)
    got = collected(CooccurrenceModel.build(letters, config).score(letters, KEYS))
    assert {k: len(v) for k, v in got.items()} == {0: 1, 1: 1, 2: 1}
    assert got[0][0] > collected(CooccurrenceModel.build(frame(spark, ["ab", "ab", "cd"]), LinkConfig()).score(frame(spark, ["ab"]), KEYS))[0][0]


def test_runs_of_the_small_corpus(spark):
    model = CooccurrenceModel.build(frame(spark, ["abab", "abc", "cab"], C3), C3)
    test = frame(spark, ["abab", "cabab"], C3)
    scores = model.score(test, KEYS)

    def seqs(theta, config=C3):
        return sorted((r["k"], r["start"], r["end"], r["seq"]) for r in extract.runs(scores, test, KEYS, theta, config).collect())

    assert seqs(0.5) == [(0, 1, 3, "ab"), (0, 3, 5, "ab"), (1, 1, 4, "cab"), (1, 4, 6, "ab")]
    assert seqs(0.4)[0] == (0, 1, 5, "abab")
    assert seqs(5.0) == []
    assert [x[3] for x in seqs(2.0) if x[0] == 1] == ["ab", "ab"]
    assert seqs(2.291227)[0][0] == 1  # a score equal to the threshold does not link
    assert (0, 1, 3, "ab") in seqs(2.291227, replace(C3, inclusive=True))


def test_shape_of_the_score_graph(spark):
    low = {2, 6, 7}
    scores = spark.createDataFrame([(0, g, 0.0 if g in low else 9.0) for g in range(1, 11)], "k long, gap int, score double")
    sentence = spark.createDataFrame([(0, "ABCDEFGHIJK")], "k long, bare string")
    assert sorted(r["seq"] for r in extract.runs(scores, sentence, KEYS, 1.0).collect()) == ["AB", "CDEF", "HIJK"]
    pieces = [r["segment"] for r in extract.segment(scores, sentence, KEYS, rule="below", threshold=1.0).orderBy("start").collect()]
    assert pieces == ["AB", "CDEF", "G", "HIJK"]


def test_invariants(spark):
    rng = random.Random(9)
    a = ["".join(rng.choices("abc", k=rng.randint(1, 12))) for _ in range(30)]
    b = ["".join(rng.choices("abd", k=rng.randint(1, 12))) for _ in range(30)]

    def rows(df):
        return sorted(tuple(r) for r in df.select("d", "x", "y", "n").collect())

    fa, fb, both = frame(spark, a), frame(spark, b), frame(spark, a + b)
    assert rows(merge_counts(count_all(fa), count_all(fb))) == rows(count_all(both))
    sums = {r["d"]: r["n"] for r in count_pairs(both).groupBy("d").agg(F.sum("n").alias("n")).collect()}
    assert sums == {d: sum(max(0, len(s) - d) for s in a + b) for d in range(1, 6)}
    assert count_letters(both).agg(F.sum("n")).first()[0] == sum(map(len, a + b))
    assert rows(count_all(chunk(both, size=3))) == rows(count_all(both)) == rows(count_all(both.repartition(7)))
    model = CooccurrenceModel.build(both)
    scores = model.score(both, KEYS)
    assert scores.count() == sum(max(0, len(s) - 1) for s in a + b)
    spans = {t: {(r["k"], r["start"], r["end"]) for r in extract.sweep(scores, KEYS, [t]).collect()} for t in (-0.5, 0.2, 0.6)}
    for low, high in ((-0.5, 0.2), (0.2, 0.6)):
        assert all(any(k == k2 and s2 <= s and e <= e2 for k2, s2, e2 in spans[low]) for k, s, e in spans[high])
    for found in spans.values():
        for k, s, e in found:
            assert e - s >= 2 and not any(k == k2 and s2 != s and s2 < e and s < e2 for k2, s2, e2 in found)


def test_edge_cases_of_letters(spark):
    df = spark.createDataFrame([(1, "aé😀b"), (2, ""), (3, " \t "), (4, None), (5, "zz")], "k long, sentence string").withColumn("bare", bare(F.col("sentence")))
    got = {r["k"]: r["letters"] for r in to_letters(df).collect()}
    assert got == {1: ["a", "é", "😀", "b"], 5: ["z", "z"]}
    empty = to_letters(df.where("false"))
    model = CooccurrenceModel.build(empty)
    assert model.counts.count() == 0 and model.score(empty, KEYS).count() == 0
    same = CooccurrenceModel.build(to_letters(df.where("k = 5")))
    assert collected(same.score(to_letters(df.where("k = 5")), KEYS)) == {5: [0.0]}


def test_sentences_keep_their_marks(spark):
    df = spark.createDataFrame([(1, "One!! Two... three\n\n> quoted. More\nEnd"), (2, None), (3, "  ")], "k long, text string")
    assert [r["sentence"] for r in to_sentences(df, ["k"]).orderBy("sent_no").collect()] == ["One!!", "Two...", "three", "> quoted.", "More", "End"]
    assert [r["sentence"] for r in to_sentences(df, ["k"], quotes=False).orderBy("sent_no").collect()] == ["One!!", "Two...", "three", "End"]


def test_letter_types(spark):
    want = {"a": "lower", "Z": "upper", "é": "accented", "7": "numeral", "あ": "hiragana", "ッ": "katakana", "ン": "katakana", "世": "kanji", "!": "symbol", " ": "space", "…": "symbol"}
    df = spark.createDataFrame([(c,) for c in want], "x string")
    assert {r["x"]: r["t"] for r in df.select("x", letter_type(F.col("x")).alias("t")).collect()} == want


def test_model_is_stored_with_its_configuration(spark, tmp_path):
    model = CooccurrenceModel.build(frame(spark, ["abab", "abc"], C3), C3)
    model.save(str(tmp_path / "m"))
    back = CooccurrenceModel.load(spark, str(tmp_path / "m"), C3)
    assert sorted(map(tuple, back.counts.select("d", "x", "y", "n").collect())) == sorted(map(tuple, model.counts.select("d", "x", "y", "n").collect()))
    with pytest.raises(ValueError):
        CooccurrenceModel.load(spark, str(tmp_path / "m"), LinkConfig())
    with pytest.raises(ValueError):
        model.merge(CooccurrenceModel(model.counts, LinkConfig()))
    pruned, lost = model.prune(2)
    assert lost.where("d = 1").first()["lost"] == model.counts.where("d = 1 and n < 2").agg(F.sum("n")).first()[0]
    assert is_small(pruned.table())


def test_large_tables_are_not_broadcast(spark, monkeypatch):
    from letterlink.operators import score

    model = CooccurrenceModel.build(frame(spark, ["abab", "abc", "cab"], C3), C3)
    test = frame(spark, ["abab", "cabab"], C3)
    want = collected(rounded(model.score(test, KEYS)))
    monkeypatch.setattr(score, "BROADCAST_BYTES", 100)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        for plan in ("wide", "arrow", "long"):
            out = model.score(test, KEYS, plan=plan)
            assert "Broadcast" not in out._jdf.queryExecution().executedPlan().toString()
            assert collected(rounded(out)) == want
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    with pytest.raises(ValueError):
        model.small_table()


def test_curve_of_one_sentence(spark):
    model = CooccurrenceModel.build(frame(spark, ["abab", "abc", "cab"], C3), C3)
    assert [(r["gap"], r["left"], r["right"], round(r["score"], 6)) for r in model.curve("c a bab").collect()] == [(1, "c", "a", 1.247465), (2, "a", "b", 2.702191), (3, "b", "a", 0.452191), (4, "a", "b", 2.291227)]


def test_order_of_a_pair_counts(spark):
    got = {(r["x"], r["y"]): r["n"] for r in count_pairs(frame(spark, ["ab", "ab", "ba"]), LinkConfig(d_max=1)).collect()}
    assert got == {("a", "b"): 2, ("b", "a"): 1}


def test_wide_plan_shuffles_sentences_once(spark):
    model = CooccurrenceModel.build(frame(spark, ["abab", "abc"]))
    table = spark.createDataFrame(model.table().collect(), model.table().schema)
    from letterlink.operators.score import gap_scores

    plan = gap_scores(frame(spark, ["abab"]), table, KEYS)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("BroadcastHashJoin") == 5 and plan.count("Exchange hashpartitioning") == 1
    assert "CartesianProduct" not in plan and "SortMergeJoin" not in plan
    packed = score_arrays(frame(spark, ["abab"]), table)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in packed


def test_scan_is_pruned(spark, sf_dir):
    from letterlink.plans.workloads import documents

    plan = documents(spark, sf_dir, "lang = 'en'")._jdf.queryExecution().executedPlan().toString()
    scan = next(x for x in plan.splitlines() if "FileScan" in x)
    assert "n_chars" not in scan and "source" not in scan and "EqualTo(lang,en)" in scan
