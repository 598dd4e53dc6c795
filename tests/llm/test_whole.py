"""The whole job: near copies by shingle sets, bytes that move, every alignment."""

import random
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from letterlink.llm import common, media, minhash, queries, resharding, simhash


def plain_shingles(text):
    words = (text or "").lower().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def jaccard_groups(rows):
    """The least id of each row's group, by comparing all pairs."""
    sets, root = [plain_shingles(t) for _, t in rows], list(range(len(rows)))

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


def test_near_copies_of_a_table_stay_once(spark):
    import corpus_pipeline

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = sorted((r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect())
    want = set(jaccard_groups(rows))
    got = corpus_pipeline.near_duplicate_stage(spark, docs, "/root/testdata/sf0.01")
    assert got.columns == docs.columns and sorted(r["doc_id"] for r in got.collect()) == sorted(want)
    assert len(want) < len({t for _, t in rows})


def test_fingerprints_bring_near_copies_together(spark, monkeypatch):
    """The stage goes by deletion variants of fingerprints too: without any band, near copies at two bits are one group."""
    import corpus_pipeline

    rng, rows = random.Random(9), []
    for c in range(12):
        words = [f"c{c}w{k}" for k in range(600)]
        for _ in range(3):
            rows.append((len(rows), " ".join(words)))
            words[rng.randrange(600)] = f"x{len(rows)}"
    rows.append((len(rows), None))
    prints = [simhash.fingerprint(t, shingle=minhash.SHINGLE) for _, t in rows]
    assert [minhash.majority(minhash._hashes(t, minhash.SHINGLE)) for _, t in rows] == prints
    top = list(range(len(rows)))
    for j in range(len(rows)):
        for i in range(j):
            if rows[j][1] is not None and (prints[i] ^ prints[j]).bit_count() <= 2:
                top = [min(top[i], top[j]) if x in (top[i], top[j]) else x for x in top]
    assert 12 < len(set(top)) < 30
    banded = minhash._banded
    monkeypatch.setattr(minhash, "_banded", lambda distinct: banded(distinct).where("false"))
    got = corpus_pipeline.near_duplicate_stage(spark, spark.createDataFrame(rows, "doc_id long, text string"), "")
    assert sorted(r["doc_id"] for r in got.collect()) == sorted(set(top))


def test_chains_and_crowds_of_near_copies(spark):
    rng, rows = random.Random(4), []
    for c in range(6):
        words = [f"c{c}w{k}" for k in range(120)]
        for _ in range(40):
            rows.append((len(rows), " ".join(words)))
            words = [w if rng.random() > 0.005 * c else f"x{rng.random()}" for w in words]
    rows += [(300, None), (301, ""), (302, "a b"), (303, "A  b"), (304, "a b c")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(r["doc_id"] for r in minhash.keep_one(df).collect()) == sorted(set(jaccard_groups(rows)))
    assert minhash.keep_one(df.where("false")).count() == 0


@pytest.mark.parametrize("bucket", [2, 16])
def test_crowds_of_copies_that_differ_in_their_own_ways(spark, monkeypatch, bucket):
    """No link of a crowd is lost, and pairs are few where edits are not shared."""
    monkeypatch.setattr(minhash, "BUCKET", bucket)
    rng, rows = random.Random(6), []
    base = [f"w{k}" for k in range(60)]
    for k in range(150):
        words = list(base)
        for _ in range(rng.randint(1, 3)):
            words[rng.randrange(60)] = f"x{k}y{rng.random()}"
        rows.append((len(rows), " ".join(words)))
        if k % 5 == 0:  # a second copy of the same edits with one more word
            rows.append((len(rows), " ".join([*words, "more"])))
        if k % 7 == 0:
            rows.append((len(rows), " ".join(words[rng.randint(0, 6) :])))
    made, plain = [], minhash._crowded
    monkeypatch.setattr(minhash, "_crowded", lambda *a: (made.append(x := plain(*a)), x)[1])
    got = minhash.keep_one(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted(r["doc_id"] for r in got.collect()) == sorted(set(jaccard_groups(rows)))
    assert made[0].count() < 0.1 * len(rows) ** 2


def test_crowds_of_copies_that_lack_parts_of_one_text(spark):
    """Copies out of each other's reach lack shingles that others lack too: their pairs do not grow with the square."""
    rng, usual, sets = random.Random(12), set(range(146)), []
    for k in range(200):
        sets.append(usual - set(rng.sample(range(146), 30)) | {1000 * (k + 1) + j for j in range(8)})
        if k % 20 == 0:  # alike, and as far from all others
            sets.append(sets[-1] ^ {rng.randrange(146)})
    item = {k: zlib.crc32(b"%d" % k) << 31 | k for s in sets for k in s | usual}
    rows = [(1, n, len(s), [item[k] for k in s ^ usual], len(s ^ usual)) for n, s in enumerate(sets)]
    differing = spark.createDataFrame(rows, "head long, node long, n int, apart array<long>, size int")
    of = spark.createDataFrame([(1, n, n, -1) for n in range(len(sets))], "head long, node long, of long, main long")
    got = {tuple(r) for r in minhash._crowded(differing, of, 0.8).collect()}
    want = {(a, b) for b in range(len(sets)) for a in range(b) if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b])}
    assert len(want) == 10 and want <= got and len(got) < len(sets)


def test_tests_of_pairs_reject_none_that_is_alike(spark):
    """A crowd's pairs, given its differences alone: all that are alike, of small and large sets, are among them."""
    rng, sets = random.Random(13), []
    for k in range(160):
        own = set(range(60)) - set(rng.sample(range(60), rng.randint(0, 30))) if k % 3 or not sets else set(rng.choice(sets))
        for _ in range(rng.randint(0, 3)):
            own ^= {rng.randrange(90)}
        sets.append(own)
    item = [zlib.crc32(b"%d" % k) << 31 | k for k in range(90)]  # all bits of an item may matter
    rows = [(1, n, len(s), [item[k] for k in s ^ set(range(60))], len(s ^ set(range(60)))) for n, s in enumerate(sets)]
    differing = spark.createDataFrame(rows, "head long, node long, n int, apart array<long>, size int")
    of = spark.createDataFrame([(1, n, n, -1) for n in range(len(sets))], "head long, node long, of long, main long")
    got = {tuple(r) for r in minhash._crowded(differing, of, 0.8).collect()}
    want = {(a, b) for b in range(len(sets)) for a in range(b) if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b])}
    # pairs whose differences share nothing are joined by the pivot: both are alike with it
    pivot = minhash._pivots(differing, 0.8).first()["pivot"]
    alone = {(a, b) for a, b in want if not (sets[a] ^ set(range(60))) & (sets[b] ^ set(range(60)))}
    assert len(want) > 60 and want - alone <= got
    assert all(k == pivot or (min(k, pivot), max(k, pivot)) in want for pair in alone for k in pair)


def test_the_most_usual_member_is_not_always_the_one_of_the_least_difference(spark):
    """Of 100 usual items one set lacks 10, one has 10 more, one lacks 11 others: only the second is alike with both."""
    rows = [(1, 1, 90, 10), (1, 2, 110, 10), (1, 3, 89, 11)]
    differing = spark.createDataFrame(rows, "head long, node long, n int, size int")
    assert [tuple(r) for r in minhash._pivots(differing, 0.8).collect()] == [(1, 2)]


def laid_out(spark, tmp_path, rows, old, new):
    """The rows in a layout of `old` shards by id, resharded to `new`; (layout before, after, touched, schema)."""
    df = spark.createDataFrame(rows, "doc_id long, text string, extra int")
    layout = resharding.Layout.create(df, f"file://{tmp_path}/out", F.pmod(F.coalesce("doc_id", F.lit(0)), F.lit(old)).cast("int"))
    before = layout.read(spark, df.schema, "old_shard")
    assert Counter(map(tuple, before.drop("old_shard").collect())) == Counter(rows)
    done = resharding.reshard(before, old_shard=F.col("old_shard"), old_shards=old, new_shards=new)
    after, touched = resharding.rewrite(layout, done, before)
    return layout, after, touched, df.schema


def test_a_rewrite_keeps_all_rows_and_drops_emptied_shards(spark, tmp_path):
    rows = [(i, "t" * 50 + str(i), i) for i in range(60)] + [(99, None, 0), (99, "", 0), (99, "", 1), (99, "", 1), (7, "t" * 50 + "7", 7), (None, None, 3), (None, "n", 4)]
    for old, new in ((4, 2), (3, 2), (2, 3), (1, 5)):
        where = tmp_path / f"{old}-{new}"
        before, after, touched, schema = laid_out(spark, where, rows, old, new)
        got = after.read(spark, schema)
        assert Counter(map(tuple, got.drop("shard").collect())) == Counter(rows) and {r["shard"] for r in got.collect()} == set(range(new))
        assert touched and resharding.Layout.load(spark, after.root) == after
        # the version before is whole until it is deleted
        assert Counter(map(tuple, before.read(spark, schema).drop("shard").collect())) == Counter(rows)
        after.delete_older(spark)
        assert Counter(map(tuple, resharding.Layout.load(spark, after.root).read(spark, schema).drop("shard").collect())) == Counter(rows)


def test_an_interrupted_rewrite_changes_nothing(spark, tmp_path, monkeypatch):
    rows = [(i, "t" * 50 + str(i), i) for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id long, text string, extra int")
    layout = resharding.Layout.create(df, f"file://{tmp_path}/out", (F.col("doc_id") * 0).cast("int"))
    before = layout.read(spark, df.schema, "old_shard")
    done = resharding.reshard(before, old_shard=F.col("old_shard"), old_shards=1, new_shards=3)
    monkeypatch.setattr(resharding.json, "dumps", lambda *_: 1 / 0)  # after the files, before the manifest
    try:
        resharding.rewrite(layout, done, before)
        raise AssertionError("the rewrite went through")
    except ZeroDivisionError:
        pass
    monkeypatch.undo()
    found = resharding.Layout.load(spark, layout.root)
    assert found == layout and Counter(map(tuple, found.read(spark, df.schema).drop("shard").collect())) == Counter(rows)
    again, touched = resharding.rewrite(layout, done, before)
    assert touched == [0, 1, 2] and again.read(spark, df.schema).count() == 60


def test_flows_move_the_fewest_bytes():
    rng = random.Random(8)
    for _ in range(40):
        m, n = rng.randint(1, 3), rng.randint(1, 3)
        supply = [rng.randint(0, 4) for _ in range(m)]
        room = [rng.randint(0, 4) for _ in range(n)]
        room[0] += max(0, sum(supply) - sum(room))

        def least(i, left):
            if i == m:
                return 0
            out = None
            for split in ([k] + list(rest) for k in range(supply[i] + 1) for rest in ([()] if n == 1 else [(a,) for a in range(supply[i] + 1)] if n == 2 else [(a, b) for a in range(supply[i] + 1) for b in range(supply[i] + 1)])):
                if sum(split) == supply[i] and all(s <= r for s, r in zip(split, left, strict=True)):
                    rest = least(i + 1, [r - s for s, r in zip(split, left, strict=True)])
                    if rest is not None and (out is None or rest + sum(s for j, s in enumerate(split) if j != i) < out):
                        out = rest + sum(s for j, s in enumerate(split) if j != i)
            return out

        flow = resharding.min_cost_flow(supply, room, [[int(i != j) for j in range(n)] for i in range(m)])
        assert [sum(r) for r in flow] == supply and all(sum(c) <= r for c, r in zip(zip(*flow, strict=True), room, strict=True))
        assert sum(flow[i][j] for i in range(m) for j in range(n) if i != j) == least(0, room)


def test_the_query_reads_what_the_move_has_written(spark, sf_dir, monkeypatch):
    text = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    layouts, plain = [], resharding.rewrite
    monkeypatch.setattr(resharding, "rewrite", lambda *a, **k: (layouts.append(x := plain(*a, **k)), x)[1])
    got = queries.op8_reshard(spark, sf_dir).collect()
    assert {r["doc_id"]: (r["size"], r["text_crc32"]) for r in got} == {k: (len(t.encode()) + 8, zlib.crc32(t.encode())) for k, t in text.items()} and len(got) == len(text)
    (layout, touched), schema = layouts[0], spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").schema
    stored = {r["doc_id"]: (r["shard"], r["text"]) for r in layout.read(spark, schema).collect()}
    assert stored == {r["doc_id"]: (r["shard"], text[r["doc_id"]]) for r in got}
    assert touched and any(r["shard"] != r["old_shard"] for r in got)


def test_no_alignment_is_cut(spark):
    song = " ".join(f"w{i * 7919 % 523}" for i in range(60))
    rows = [(k, 0, song) for k in (50, 100, *range(1, 12))] + [(200 + k, 0, f"intro{k} " + song) for k in range(1, 9)]
    prints = media.fingerprints(spark.createDataFrame(rows, "conv_id long, turn long, text string"), id_columns=["conv_id", "turn"], media_column="text", samples=media.sonify)
    others = {k for k, _, _ in rows}
    got = media.search(prints, id_columns=["conv_id", "turn"]).collect()
    for q in (50, 100):
        assert sorted(r["match_conv_id"] for r in got if r["query_conv_id"] == q) == sorted(others - {q})
    got = media.search(prints, id_columns=["conv_id", "turn"], expand=False).collect()
    members = {}
    for r in got:
        if r["query_conv_id"] is None:
            members.setdefault(r["match_conv_id"], set()).add(r["member_conv_id"])
    for q in (50, 100):
        firsts = [r["match_conv_id"] for r in got if r["query_conv_id"] == q and r["matched"]]
        assert set().union(*(members.get(f, {f}) for f in firsts)) == others and len(firsts) < len(others)
    assert max(r["rank"] for r in media.search(prints, id_columns=["conv_id", "turn"], best=2).collect()) == 2


def plain_best(a, b):
    """The alignment that `media.align` is to find, by trying every offset and counting integer by integer."""
    tried = []
    for offset in range(1 - len(b), len(a)):
        pairs = [(a[j + offset], b[j]) for j in range(len(b)) if 0 <= j + offset < len(a)]
        n = sum(x == y for x, y in pairs)
        if n >= min(media.VOTES, len(a), len(b)):
            tried.append((-n, offset, len(pairs), sum((int(x) ^ int(y)).bit_count() for x, y in pairs) / 32 / len(pairs)))
    for n, offset, overlap, error in sorted(tried):
        if error <= media.ERROR and overlap >= min(media.OVERLAP, len(a), len(b)):
            return offset, -n, overlap, round(error, 9), True
    best = min(((error, -overlap, n, offset) for n, offset, overlap, error in tried), default=None)
    return best and (best[3], -best[2], -best[1], round(best[0], 9), False)


def test_the_query_finds_what_comparing_all_pairs_finds(spark, sf_dir, monkeypatch):
    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "text").collect()
    prints = {(r["conv_id"], r["turn"]): media.fingerprint(media.sonify(r["text"])) for r in turns}
    prints = {k: v for k, v in prints.items() if len(v)}
    want = {}
    for q, a in prints.items():
        if q[0] % 50 == 0:
            all_ = {m: plain_best(a, b) for m, b in prints.items() if m != q}
            good = {m: f for m, f in all_.items() if f and f[4]}
            rest = [(f[3], -f[2], m) for m, f in all_.items() if f]
            want[q] = good or ({min(rest)[2]: all_[min(rest)[2]]} if rest else {None: None})
    got = {}
    for r in queries.op4_align_audio(spark, sf_dir).where("query_conv_id is not null").collect():
        match = None if r["match_conv_id"] is None else (r["match_conv_id"], r["match_turn"])
        got.setdefault((r["query_conv_id"], r["query_turn"]), {})[match] = None if match is None else (r["shift"], r["votes"], r["overlap"], round(r["bit_error"], 9), r["matched"])
    assert len({v.tobytes() for v in prints.values()}) == len(prints)  # else groups of equal fingerprints would stand for their first
    assert got.keys() == want.keys() and got
    for q in want:
        assert got[q].keys() == want[q].keys() or not any(f and f[4] for f in want[q].values())
        assert [f[3:] for f in got[q].values() if f] == [f[3:] for f in want[q].values() if f] or got[q] == want[q]


def test_alignments_are_those_of_a_plain_loop():
    rng = np.random.default_rng(2)
    for k in range(150):
        a, b = (rng.integers(0, 6, rng.integers(1, 14)).astype(np.uint32) * np.uint32(0x01010101 if k % 2 else 0xFFFF) for _ in range(2))
        got = media.align(a, b)
        want = plain_best(a.tolist(), b.tolist())
        assert (got is None) == (want is None) and (got is None or got[3:] == (pytest.approx(want[3]), want[4]))
        if got and got[4]:
            assert got[:3] == want[:3]


def test_long_recordings_of_one_note_take_little_memory(spark, monkeypatch):
    monkeypatch.setattr(media, "PAIRS", 1000)
    one, two = np.full(3000, 7, np.uint32), np.full(2500, 7, np.uint32)
    assert media.align(one, two) == (0, 2500, 2500, 0.0, True)
    counts = media.votes(one, two)
    assert counts.sum() == 3000 * 2500 and counts.max() == 2500
    monkeypatch.undo()
    rows = [(50 * k, 0, "note " * (2000 + 17 * k)) for k in range(4)] + [(1 + k, 0, "note " * (1500 + 11 * k)) for k in range(8)]
    prints = media.fingerprints(spark.createDataFrame(rows, "conv_id long, turn long, text string"), id_columns=["conv_id", "turn"], media_column="text", samples=media.sonify)
    got = media.search(prints, id_columns=["conv_id", "turn"]).collect()
    assert len(got) == 4 * 11 and all(r["matched"] and r["bit_error"] < 0.05 for r in got)


def test_short_turns_have_integers_and_later_offsets_are_tried():
    for text in ("yes", "two words", "a turn of under seventeen words"):
        own = media.fingerprint(media.sonify(text))
        assert len(own) == 1 and media.align(own, own) == (0, 1, 1, 0.0, True)
    rng = np.random.default_rng(3)
    query = rng.integers(0, 1 << 32, 12, np.uint64).astype(np.uint32)
    held = rng.integers(0, 1 << 32, 120, np.uint64).astype(np.uint32)
    held[:12] = query
    held[6:12] ^= np.uint32(1)  # six equal integers, and one bit in the others
    held[100:112] = np.r_[query[:7], ~query[7:]]  # seven equal integers, and all bits in the others
    assert media.align(query, held)[:2] == (0, 6)


def test_a_task_gives_its_memory_back_when_it_ends(monkeypatch):
    calls = []
    monkeypatch.setattr(common, "give_back", lambda: calls.append(1))
    run = common.frugal(lambda batches: (x + 1 for x in batches))
    assert list(run([1, 2])) == [2, 3] and calls == [1]
