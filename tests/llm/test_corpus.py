"""Mixing, near-duplicates, resharding, neighbours, audio and classifiers against brute force; and the pipeline."""

import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from letterlink.llm import language, media, mixing, neighbours, quality, queries, resharding, simhash, toxicity
from letterlink.llm.common import running_totals
from letterlink.llm.graph import components

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def odd_documents(spark):
    """Nulls, empty and long texts, repeated rows, and columns with names that operators use."""
    rows = [(1, "a b c d", "s", 9), (1, "a b c d", "s", 9), (2, None, "s", 9), (3, "", None, 9), (None, "x y", None, 9), (None, None, "t", 9), (4, "w " * 5000, "t", 9), (5, "A B c d", "t", 9)]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, size int").withColumns({c: F.lit(1) for c in ("shard", "slot", "block", "id", "label", "fp", "score")})


# mixing

def test_permutations_are_permutations():
    for n in (1, 2, 3, 63, 64, 65, 1000):
        for key in (0, 5):
            assert sorted(mixing.permute(np.arange(n), n, key).tolist()) == list(range(n))
    assert mixing.permute(np.arange(1000), 1000, 1).tolist() != mixing.permute(np.arange(1000), 1000, 2).tolist()


def test_targets_stop_at_the_cap_and_the_rest_is_reshared():
    assert mixing.water_fill([10, 100], [5, 1], 3) == [30, 80]
    assert mixing.water_fill([0, 10], [5, 1], 3) == [0, 10]
    assert mixing.water_fill([], [], 3) == []


def test_draws_meet_what_is_owed():
    rng = np.random.default_rng(0)
    owed = np.array([500, 3, 0, 70])
    while owed.sum():
        got = mixing.draw(owed, min(40, owed.sum()), rng)
        assert (got <= owed).all() and got.sum() == min(40, owed.sum())
        owed = owed - got


def test_mix_of_all_documents(spark, sf_dir):
    got = queries.op1_mix_sources(spark, sf_dir).toPandas()
    text = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    assert {r.doc_id: r.size for r in got[["doc_id", "size"]].itertuples(index=False)} == {k: len(WORD.findall(t)) for k, t in text.items()}
    assert (got["taken"] <= 3 * got["size"]).all()
    sums = got.groupby("source").agg(size=("size", "sum"), stated=("source_size", "first"), target=("target", "first"), taken=("taken", "sum"))
    assert (sums["size"] == sums["stated"]).all() and sums["target"].sum() == pytest.approx(sums["size"].sum())
    assert ((sums["taken"] - sums["target"]).abs() <= 2 * mixing.BLOCK).all()
    again = queries.op1_mix_sources(spark, sf_dir).toPandas()
    assert got.sort_values("doc_id").reset_index(drop=True).equals(again.sort_values("doc_id").reset_index(drop=True))


def test_mix_of_odd_documents(spark):
    made = mixing.plan(odd_documents(spark), block=4, slots=8)
    got = made.taken().collect()
    assert len(got) == 8 and all(r["taken"] <= 3 * r["size"] for r in got)
    other = mixing.plan(odd_documents(spark).repartition(5), block=4, slots=8).taken().collect()
    assert sorted(map(str, got)) == sorted(map(str, other))
    assert mixing.plan(odd_documents(spark).where("false")).taken().count() == 0


def test_mixed_texts_hold_the_words_taken(spark):
    rng = random.Random(3)
    rows = [(i, " ".join(f"d{i}w{k}" for k in range(rng.randint(0, 90))), "ab"[i % 2]) for i in range(40)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").withColumn("n_chars", F.length("text"))
    taken = {r["id"]: r["taken"] for r in mixing.plan(df, block=8, slots=16).taken().collect()}
    words = Counter()
    for r in mixing.mixed_documents(df, block=8, slots=16).collect():
        own = r["text"].split()
        assert all(w.startswith(f"d{r['doc_id']}w") for w in own) and r["n_chars"] == len(r["text"])
        words[r["doc_id"]] += len(own)
    assert {k: v for k, v in taken.items() if v} == dict(words)
    assert mixing.cut_words("a  b\tc\nd", [(0, 1), (1, 1), (3, 1)]) == "a  b\nd"


def test_slots_of_a_pass_take_each_block_once(spark):
    rows = [(i, "w " * 64, "a") for i in range(10)] + [(99, "w", "b")]
    made = mixing.plan(spark.createDataFrame(rows, "doc_id long, text string, source string"), block=16, slots=7)
    got = made.slots.collect()
    assert max(Counter((r["number"], r["taken_pass"], r["block"]) for r in got).values()) == 1
    assert len({(r["shard"], r["slot"]) for r in got}) == len(got)


def test_running_totals_do_not_depend_on_buckets(spark):
    df = spark.createDataFrame([(i % 2, i, i % 5) for i in range(50)], "g int, i int, v int")
    for size in (3, 1000):
        got = running_totals(df, "g", [F.col("i")], {"before": F.col("v"), "place": F.lit(1)}, rows_per_bucket=size).collect()
        for g in (0, 1):
            own = sorted((r for r in got if r["g"] == g), key=lambda r: r["place"])
            assert [r["place"] for r in own] == list(range(25))
            assert [r["before"] for r in own] == [sum(x["v"] for x in own[:k]) for k in range(25)]


# near-duplicates

def plain_fingerprint(text):
    words = [w for w in re.split(rb"[\x20\x09-\x0D]+", (text or "").encode().lower()) if w]
    if not words:
        return 0
    hashes = [xxhash.xxh64_intdigest(b" ".join(words[i : i + 3]), 42) for i in range(max(1, len(words) - 2))]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def groups_of(prints, names):
    parent = list(range(len(prints)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(prints)):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= 2:
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    least = {}
    for i, n in enumerate(names):
        if n is not None:
            least[root(i)] = min(n, least.get(root(i), n))
    return [least.get(root(i)) for i in range(len(prints))]


def test_near_duplicates_of_a_table(spark, sf_dir):
    rows = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").collect()
    prints = [plain_fingerprint(r["text"]) for r in rows]
    want = {r["doc_id"]: (f"{p:016x}", c) for r, p, c in zip(rows, prints, groups_of(prints, [r["doc_id"] for r in rows]), strict=True)}
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in queries.op3_simhash_groups(spark, sf_dir).collect()}
    assert got == want


def test_near_duplicates_of_odd_documents(spark):
    rows = odd_documents(spark).collect()
    prints = [plain_fingerprint(r["text"]) for r in rows]
    want = Counter((r["doc_id"], c) for r, c in zip(rows, groups_of(prints, [r["doc_id"] for r in rows]), strict=True))
    assert Counter((r["doc_id"], r["component"]) for r in simhash.near_duplicates(odd_documents(spark)).collect()) == want
    kept = simhash.keep_one(odd_documents(spark)).collect()
    assert sorted(r["doc_id"] if r["doc_id"] is not None else -1 for r in kept) == [-1, 1, 2, 4] and kept[0].asDict().keys() == rows[0].asDict().keys()
    assert simhash.near_duplicates(odd_documents(spark).where("false")).count() == 0


@pytest.mark.parametrize("bucket", [2, 16, 1000])
def test_crowded_variants_lose_no_link(spark, bucket):
    rng, values = random.Random(3), set()
    for c in range(30):
        centre = rng.getrandbits(64)
        for _ in range(50 if c < 3 else 4):
            x = centre
            for _ in range(rng.randint(0, 3)):
                x ^= 1 << rng.randrange(64 if c > 1 else 20)
            values.add(x)
            centre = x if c == 2 else centre
    signed = sorted(simhash._signed(v) for v in values)
    want = groups_of([v & (1 << 64) - 1 for v in signed], signed)
    reached = {r["node"]: r["component"] for r in components(simhash.links(spark.createDataFrame([(v,) for v in signed], "fp long"), bucket=bucket)).collect()}
    assert [reached.get(v, v) for v in signed] == want


def test_components_of_a_path_and_a_star(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, k) for k in range(101, 140)] + [(7, 7), (None, 3)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**{i: 0 for i in range(41)}, **{k: 100 for k in range(100, 140)}}


# resharding

def test_flow_is_cheapest():
    flow = resharding.min_cost_flow([5, 0, 7], [4, 4, 4], [[0, 1, 1], [1, 0, 1], [1, 1, 0]])
    assert [sum(r) for r in flow] == [5, 0, 7] and [sum(c) for c in zip(*flow, strict=True)] == [4, 4, 4]
    assert sum(flow[i][j] for i in range(3) for j in range(3) if i != j) == 4
    with pytest.raises(ValueError):
        resharding.min_cost_flow([5], [4], [[0]])


def test_shards_of_all_documents(spark):
    got = queries.op8_reshard(spark, "/root/testdata/sf0.01").toPandas()
    text = {r["doc_id"]: r["text"] for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").collect()}
    assert all(r.size == len(text[r.doc_id].encode()) + 8 and r.text_crc32 == zlib.crc32(text[r.doc_id].encode()) for r in got[["doc_id", "size", "text_crc32"]].itertuples(index=False))
    by = got.groupby("shard")
    assert sorted(by.groups) == list(range(24)) and all(sorted(s) == list(range(len(s))) for s in by["slot"].apply(list))
    sums = by["size"].sum()
    assert sums.max() / sums.min() < 1.02
    assert (got.groupby("text_crc32")["shard"].nunique() == 1).all()
    done = resharding.reshard(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"))
    assert done.moved_bytes <= 1.05 * done.least_bytes


def test_shards_of_odd_documents(spark):
    done = resharding.reshard(odd_documents(spark), new_shards=3)
    rows = resharding.with_slots(done.rows).collect()
    assert len(rows) == 8 and sum(r["size"] for r in rows) == sum(len((r["text"] or "").encode()) + 8 for r in odd_documents(spark).collect())
    assert resharding.reshard(odd_documents(spark).where("false")).rows.count() == 0


# neighbours

def exact(rows, every, k):
    good = [(i, np.array(v, float)) for i, v in rows if i is not None and v and all(x is not None and np.isfinite(x) for x in v) and any(v)]
    out = {}
    for n, (q, v) in enumerate(good):
        if q % every == 0:
            near = sorted(((-float(w @ v), i) for m, (i, w) in enumerate(good) if m != n and len(w) == len(v)))[:k]
            out[q] = [(i, -s) for s, i in near]
    return out


def recall(spark, df, **options):
    rows = [(r[0], r[1]) for r in df.select("vec_id", "embedding").collect()]
    ids, x = np.array([r[0] for r in rows]), np.array([r[1] for r in rows], float)
    got = {}
    for r in neighbours.search(df, **options).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    hits = total = 0
    for q in np.flatnonzero(ids % 20 == 0):
        s = x @ x[q]
        s[q] = -np.inf
        want = ids[np.lexsort((ids, -s))[:20]]
        own = sorted(got[ids[q]])
        assert [r for r, _, _ in own] == list(range(1, 21))
        assert [s for _, _, s in own] == sorted((s for _, _, s in own), reverse=True)
        assert all(s == pytest.approx(float(x[q] @ x[np.flatnonzero(ids == v)[0]]), abs=1e-12) for _, v, s in own[:3])
        hits, total = hits + len(set(want) & {v for _, v, _ in own}), total + 20
    return hits / total


def fitted(df, k=20, **options):
    rows, asking = neighbours.prepared(df, every=20, id_column="vec_id", vector_column="embedding")
    facts = rows.agg(F.count("*"), F.max(F.aggregate("vector", F.lit(0.0), lambda s, x: s + x * x)), F.max("width")).first()
    return neighbours.fit(rows, asking, facts[2], facts[0], facts[1] ** 0.5 * (1 + 1e-9), k=k, **options)


@pytest.mark.parametrize("table", ["sf0.01", "sf0.1"])
def test_recall_on_a_table(spark, table):
    df = spark.read.parquet(f"/root/testdata/{table}/embeddings.parquet")
    plan = fitted(df)
    # directions at random: the trees hold a good part of the table, but not all of it
    share = 1 - (1 - 1 / (2 * (plan.width + 1))) ** plan.trees
    assert plan.depth >= 1 and 0 < plan.entries < plan.rows and share < 0.65 and plan.found >= 0.95
    assert recall(spark, df, part=300, chunk=16) >= 0.9


def test_recall_with_few_candidates_where_vectors_cluster(spark):
    rng = np.random.default_rng(5)
    centres = rng.normal(size=(150, 24))
    x = np.repeat(centres, 40, axis=0) + rng.normal(0, 0.05, (6000, 24))
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    plan = fitted(df)
    assert plan.trees <= 16 and plan.entries < 0.1 * plan.rows
    rows, asking = neighbours.prepared(df, every=20, id_column="vec_id", vector_column="embedding")
    touched = neighbours.candidates(rows, asking, plan, keep=10**6).select("query", "uid").distinct().count()
    assert touched < 0.2 * 300 * 6000
    assert recall(spark, df, part=500, chunk=32) >= 0.9


def test_prefixes_of_a_query_descend_and_ascend():
    rng = np.random.default_rng(1)
    x = np.repeat(rng.normal(size=(50, 16)), 8, axis=0) + rng.normal(0, 0.01, (400, 16))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    forest = neighbours.Forest(16, 1.0 + 1e-9, trees=8, depth=3)
    held, asked = forest.strings(x), forest.strings(x[:40], query=True)
    for q in range(40):
        same = held == asked[q]
        assert (same[:, :, 1:] <= same[:, :, :-1]).all()  # what shares a prefix shares each shorter one
        own = np.flatnonzero(same[:, :, 2].any(axis=1))
        assert {*range(q // 8 * 8, q // 8 * 8 + 8)} <= {*own.tolist()} and len(own) < 100


def test_neighbours_of_odd_vectors(spark):
    rng = random.Random(2)
    rows = [(i, [rng.uniform(-2, 2) for _ in range(4)]) for i in range(60)] + [(100, None), (120, [0.0] * 4), (140, [1.0, None, 0.0, 0.0]), (160, [float("nan")] * 4), (180, []), (None, [1.0] * 4), (20, [0.5] * 4), (200, [1.0, 2.0]), (201, [2.0, 2.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumns({"rank": F.lit(1), "block": F.lit(2), "score": F.lit(0)})
    got = {}
    for r in neighbours.search(df, k=5, part=16, chunk=2, target=1.0).orderBy("rank").collect():
        got.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
    want = exact([(i, v) for i, v in rows if i != 20], 20, 5)
    assert {q for q in got} == {0, 20, 40, 200} and got[200] == [(201, 6.0)]
    near = exact(rows, 20, 5)
    for q in (0, 40):
        assert [i for i, _ in got[q]] == [i for i, _ in near[q]] and [s for _, s in got[q]] == pytest.approx([s for _, s in near[q]])
    assert len(got[20]) == 10 and want.keys() == {0, 40, 200}  # both rows of id 20 ask
    assert neighbours.search(df.where("false")).count() == 0


# audio

def test_alignment_finds_shift_and_noise():
    text = " ".join(f"w{i * 7919 % 523}" for i in range(200))
    samples = media.sonify(text)
    late = np.r_[np.zeros(5 * media.HOP, np.int16), samples].astype(float) + np.random.default_rng(0).normal(0, 500, len(samples) + 5 * media.HOP)
    shift, votes, overlap, error, matched = media.align(media.fingerprint(samples), media.fingerprint(late.astype(np.int16)))
    assert shift == -5 and votes > 30 and overlap > 150 and error < 0.1 and matched
    other = media.fingerprint(media.sonify(" ".join(f"v{i * 31 % 977}" for i in range(200))))
    assert media.bit_error(media.fingerprint(samples), other, 0)[0] > 0.35


def test_integral_image_is_the_plain_sum():
    image = np.random.default_rng(1).random((20, 12))
    got = media.responses(image)
    for k, (kind, y, h, w) in enumerate(media.filter_bank()):
        if kind == 0:
            a, whole = image[:w, y : y + h // 2].sum(), image[:w, y : y + h].sum()
            assert got[0, k] == pytest.approx(np.log1p(a) - np.log1p(whole - a))


def test_search_of_recordings(spark):
    rng = random.Random(5)
    songs = [" ".join(str(rng.randrange(900)) for _ in range(60)) for _ in range(12)]
    rows = [(k, 0, s) for k, s in enumerate(songs)] + [(50, 0, songs[3]), (50, 1, "intro words here " + songs[7]), (100, 0, None), (100, 1, "too short"), (None, 1, songs[1]), (50, 0, songs[3])]
    df = spark.createDataFrame(rows, "conv_id long, turn long, text string").withColumn("rank", F.lit(3))
    prints = media.fingerprints(df, id_columns=["conv_id", "turn"], media_column="text", samples=media.sonify)
    got = [r for r in media.search(prints, id_columns=["conv_id", "turn"]).collect() if r["matched"]]
    first = {(r["query_conv_id"], r["query_turn"], r["match_conv_id"]): (r["shift"], round(r["bit_error"], 2)) for r in got}
    assert first[50, 1, 7][0] == 3 and first[50, 1, 7][1] < 0.1
    assert first[50, 0, 3] == (0, 0.0) and first[50, 0, 50] == (0, 0.0)
    assert all(r["query_conv_id"] % 50 == 0 and r["match_conv_id"] is not None for r in got)
    assert media.search(prints.where("false"), id_columns=["conv_id", "turn"]).count() == 0
    assert len(media.samples_of_bytes(b"\x01\x00\x02")) == 1 and len(media.fingerprint(np.zeros(0, np.int16))) == 0


# classifiers

def test_gradients_are_the_slopes_of_the_loss():
    rng = np.random.default_rng(0)
    net = language.Network(["a", "b"], hidden=3)
    for way in (net.ahead, net.back):
        way.weights = {k: v.astype(np.float64) for k, v in way.weights.items()}
    columns, aim = rng.integers(1, 200, (6, 4)), rng.normal(size=(6, 3, 4))
    states, kept = net.ahead.states(columns)
    slopes = net.ahead.gradients(kept, aim)
    for name, at in (("state", (1, 2)), ("state", (7, 0)), ("byte", (4, int(columns[2, 1])))):
        w, e = net.ahead.weights[name], 1e-4
        w[at] += e
        up = (net.ahead.states(columns)[0] * aim).sum()
        w[at] -= 2 * e
        down = (net.ahead.states(columns)[0] * aim).sum()
        w[at] += e
        assert slopes[name][at] == pytest.approx((up - down) / (2 * e), rel=1e-2, abs=1e-3)


def test_positions_do_not_depend_on_company():
    net = language.Network(["a", "b", "c"])
    scorer = net.scorer()
    texts = ["hello", "", "ünïcode text " * 60, "x"]
    pooled = scorer.pool(texts)
    for t, p in zip(texts, pooled, strict=True):
        labels = scorer.label(t)
        assert len(labels) == len(t.encode()) and (labels.mean(axis=0) if len(labels) else 0 * p) == pytest.approx(p, abs=1e-5)


def test_languages_of_held_out_documents(spark, sf_dir):
    got = queries.op2_language(spark, sf_dir).join(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "lang"), "doc_id").toPandas()
    assert len(got) == 200 and (got["held_out"] == got["doc_id"].map(lambda i: zlib.crc32(str(i).encode()) % 4 == 2)).all()
    assert (got["lang"] == got["lang_pred"])[got["held_out"]].mean() > 0.95


@pytest.mark.parametrize("labels", [("en", "fr"), ("en", "fr", "de")])
def test_languages_whose_documents_are_copies(spark, labels):
    texts = {"en": "the quick brown fox jumps over the lazy dog and the other thing", "fr": "le renard brun saute par dessus le chien paresseux où est-il", "de": "der schnelle braune fuchs springt über den faulen hund und schläft"}
    rows = [(k * 10_000 + i, texts[x], x) for k, x in enumerate(labels) for i in range(900)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    names, windows, classes = language.training_windows(df)
    assert names == sorted(labels) and set(classes.tolist()) == set(range(len(labels))) and len(windows) == 2 * language.SLICES * len(labels)
    got = language.identify(df, language.fit(df)).join(df.select("doc_id", "lang"), "doc_id")
    assert got.where("lang <> lang_pred").count() == 0


def test_sample_does_not_depend_on_partitions(spark, sf_dir):
    df = spark.read.parquet(f"{sf_dir}/documents.parquet")
    one, other = language.training_windows(df, documents=20), language.training_windows(df.repartition(7), documents=20)
    assert one[0] == other[0] and (one[1] == other[1]).all() and (one[2] == other[2]).all()
    assert len(one[1]) < 4 * 2 * language.SLICES * 60


def plain_language(net, text):
    """The network byte by byte, in one piece: mean of the softmax over all positions."""

    def states(way, raw):
        h, out = np.zeros(net.hidden), []
        for x in raw:
            a, u, n = way.weights["byte"][:, x].astype(float), way.weights["state"].astype(float) @ h, net.hidden
            r, z = 1 / (1 + np.exp(-(a[:n] + u[:n]))), 1 / (1 + np.exp(-(a[n : 2 * n] + u[n : 2 * n])))
            new = np.tanh(a[2 * n :] + r * u[2 * n :])
            h = new + z * (h - new)
            out.append(h)
        return np.array(out)

    raw = np.frombuffer(text.encode(), np.uint8)
    a, b = states(net.ahead, raw), states(net.back, raw[::-1])[::-1]
    logits = a @ net.out["ahead"].T + b @ net.out["back"].T + net.out["bias"].T
    odds = np.exp(logits - logits.max(axis=1, keepdims=True))
    return (odds / odds.sum(axis=1, keepdims=True)).mean(axis=0)


def test_shares_are_those_of_a_plain_loop(spark, sf_dir):
    df = spark.read.parquet(f"{sf_dir}/documents.parquet")
    net = language.fit(df.where("doc_id % 2 = 0"), steps=60)
    texts = [r["text"][:180] for r in df.limit(8).collect()] + ["x", "é"]
    for t, p in zip(texts, net.scorer().pool(texts), strict=True):
        assert p == pytest.approx(plain_language(net, t), abs=2e-4)  # texts of one window


def test_odd_documents_of_the_classifiers(spark):
    df = odd_documents(spark).withColumns({"lang": F.lit("xx"), "lang_pred": F.lit("no")})
    net = language.fit(df)
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language.identify(df, net).where("doc_id is not null").collect()}
    assert got[2] == got[3] == ("und", 0.0) and got[4][0] == "xx"
    nothing = language.fit(df.where("false"))
    assert {r["lang_pred"] for r in language.identify(df, nothing).collect()} == {"und"}
    labels = spark.createDataFrame([(1, 1, 1), (1, 1, None), (None, 0, 0), (9, 0, 0)], "doc_id long, toxic int, quality int")
    for part, name in ((toxicity, "toxic"), (quality, "quality")):
        for given in (labels, labels.where("false")):
            out = part.score(df, part.fit(df, given, F.lit(True), label=name)).collect()
            assert len(out) == 8 and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.5) for r in out)
        assert part.score(df.where("false"), part.fit(df, labels, F.lit(True), label=name)).count() == 0


def test_grammar_of_clauses():
    model = toxicity.Model({"idiot": 6.0}, {"mor": 5.0, "moro": 5.0}, 1.0, -4.0)

    def made(clause):
        return [m for m, _ in model.clause(clause.split())]

    assert made("an idiot")[1] == "insult" and made("you idiot")[1] == "addressed"
    assert made("not an idiot")[2] == "denied" and made("not a b c idiot")[4] == "insult"
    assert made("she said idiot")[2] == "reported"
    assert made("kill you")[1] == "threatened" and "threatened" not in made("kill the process now you")
    assert model.total("You idiot. Fine") > model.total("An idiot. Fine") > model.total("Not an idiot.") > model.total("Nothing") == model.total(None) == 0
    assert model.weight("moronic") == 5.0 and model.weight("moo") == 0


def test_toxic_and_good_held_out_documents(spark):
    path = "/root/testdata/sf0.01"
    labels = spark.read.parquet(f"{path}/labels.parquet").toPandas().set_index("doc_id")
    for query, name, least in ((queries.op6_toxicity, "toxic", 0.93), (queries.op7_quality, "quality", 0.95)):
        got = query(spark, path).toPandas()
        own = got[got["held_out"] & got["doc_id"].isin(labels.index)]
        assert len(got) == 1000 and (own["predicted"].to_numpy() == labels.loc[own["doc_id"], name].to_numpy()).mean() > least


def test_toxic_held_out_documents_are_found_and_clean_ones_left_alone(spark):
    path = "/root/testdata/sf0.1"
    labels = spark.read.parquet(f"{path}/labels.parquet").toPandas().set_index("doc_id")["toxic"]
    got = queries.op6_toxicity(spark, path).where("held_out").select("doc_id", "predicted").toPandas().set_index("doc_id")["predicted"]
    both = labels.to_frame().join(got, how="inner")
    hits = ((both["toxic"] == 1) & (both["predicted"] == 1)).sum()
    assert hits / (both["toxic"] == 1).sum() > 0.85 and hits / (both["predicted"] == 1).sum() > 0.95


def test_descent_parts_what_can_be_parted():
    rng = np.random.default_rng(0)
    rows = [np.unique(np.r_[rng.integers(10, 400, 20), [1] if k % 2 else [2]]) for k in range(80)]
    y = np.array([1 if k % 2 else -1 for k in range(80)])
    ratios = quality.log_count_ratios(quality.class_counts(rows, y), (40, 40))
    assert ratios[1] > 0 > ratios[2] and ratios[500] == 0
    weights, bias = quality.dual_descent(rows, y, ratios, price=1.0)
    assert all(np.sign(weights[r].sum() + bias) == t for r, t in zip(rows, y, strict=True))


# the pipeline

def jaccard_groups(rows):
    """The least id of each row's group, by comparing the sets of five-word shingles of all pairs."""
    sets, root = [], list(range(len(rows)))
    for _, t in rows:
        words = (t or "").lower().split()
        sets.append({tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set())

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] == sets[j] or (both and 5 * both >= 4 * (len(sets[i]) + len(sets[j]) - both)):
                a, b = top(i), top(j)
                root[max(a, b)] = min(a, b)
    return [rows[top(i)][0] for i in range(len(rows))]


def test_pipeline_against_its_parts(spark):
    pipeline = pytest.importorskip("corpus_pipeline")
    path = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{path}/documents.parquet")
    assert [n for n, _ in pipeline.STAGES] == ["language", "toxicity", "near_duplicates", "mixing", "tokens"]
    from letterlink.llm.common import written

    rows, now = {}, docs
    for name, stage in pipeline.STAGES:
        now = written(stage(spark, now, path), name)
        rows[name] = now
        if name != "tokens":
            assert now.columns == docs.columns
    letters = [r["doc_id"] for r in docs.collect() if r["text"] and any(c.isalpha() for c in r["text"])]
    assert sorted(r["doc_id"] for r in rows["language"].collect()) == sorted(letters)
    labels = spark.read.parquet(f"{path}/labels.parquet")
    clean = rows["language"].join(labels.where("toxic = 0"), "doc_id", "left_semi")
    assert rows["toxicity"].join(clean.select("doc_id"), "doc_id", "left_semi").count() >= 0.98 * clean.count()
    kept = [(r["doc_id"], r["text"]) for r in rows["toxicity"].select("doc_id", "text").collect()]
    assert sorted(r["doc_id"] for r in rows["near_duplicates"].collect()) == sorted(set(jaccard_groups(sorted(kept))))
    words = rows["near_duplicates"].select(F.sum(F.regexp_count("text", F.lit(r"\S+")))).first()[0]
    mixed = rows["mixing"].select(F.sum(F.regexp_count("text", F.lit(r"\S+")))).first()[0]
    assert abs(mixed - words) < 0.02 * words
    assert rows["tokens"].count() == rows["mixing"].count()
    assert rows["tokens"].where("n_tokens <> size(ids)").count() == 0


def test_stages_keep_columns_of_any_name(spark):
    pipeline = pytest.importorskip("corpus_pipeline")
    names = ["lang_pred", "lang_score", "toxic_score", "_name", "_hash", "_source", "_spans", "_row", "id", "label", "text_hash", "node", "taken", "shard"]
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").withColumns({n: F.concat(F.lit(n), F.col("doc_id").cast("string")) for n in names})
    docs = docs.unionByName(docs.where("doc_id < 3")).unionByName(docs.where("doc_id = 5").withColumn("text", F.lit(None).cast("string"))).unionByName(docs.where("doc_id = 6").withColumn("doc_id", F.lit(None).cast("long")))
    for name, stage in pipeline.STAGES[:-1]:
        out = stage(spark, docs, "/root/testdata/sf0.001")
        assert out.schema.simpleString() == docs.schema.simpleString(), name
        rows = out.collect()
        assert rows and all(r[n] == f"{n}{r['doc_id']}" for r in rows for n in names if r["doc_id"] is not None), name
        assert stage(spark, docs.where("false"), "/root/testdata/sf0.001").count() == 0


def test_pipeline_run_leaves_one_folder_a_stage(spark):
    pipeline = pytest.importorskip("corpus_pipeline")
    from letterlink.llm.common import intermediates

    before = intermediates()
    out = pipeline.run(spark, "/root/testdata/sf0.001")
    assert len([p for p in intermediates() if p not in before]) == 1 and out.count() > 0 and {"doc_id", "ids", "n_tokens"} == {*out.columns}


def test_rows_of_the_driver_reach_the_mix_without_python_workers(spark):
    df = spark.sql("SELECT id AS doc_id, concat('w', id, ' x y z') AS text, IF(id % 3 = 0, NULL, concat('s', id % 3)) AS source FROM range(30)")
    made = mixing.plan(df, block=2, slots=8)
    assert "PythonRDD" not in made.sources._jdf.queryExecution().toRdd().toDebugString()
    assert [(r["source"], r["number"]) for r in made.sources.orderBy("number").collect()] == [("s1", 0), ("s2", 1), (None, 2)]
    assert made.slots.count() == sum(r["slots"] for r in made.sources.collect())
    none = mixing.plan(df.where("doc_id < 0"))
    assert none.sources.count() == none.slots.count() == 0


@pytest.mark.parametrize("source", ["make_timestamp(2024, 7, 1, k, 0, 0)", "make_date(2024, 7, k + 1)", "k", "k / 2", "k = 1"])
def test_mix_of_sources_of_any_type(spark, source):
    df = spark.sql(f"SELECT doc_id, text, {source} AS source FROM (SELECT id AS doc_id, 'w x y z' AS text, int(id % 2) AS k FROM range(20))")
    assert mixing.plan(df, block=2, slots=8).documents.count() == 20
