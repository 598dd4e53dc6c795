"""BPE against the tokenizers library, and token files as exact round trips."""

import hashlib
import random
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyarrow import fs

tokenizers = pytest.importorskip("tokenizers")

from letterlink.llm import bpe, queries, token_files  # noqa: E402
from letterlink.llm.common import in_pieces  # noqa: E402

LETTERS = [" ", "  ", "\n", "\t", "a", "b", "é", "ß", "1", "23", "'s", "'ll", "!", "...", "<|endoftext|>", " ", "\x1c", "\x85", "　", "😀", "日本", "the", "\r\n", "<|", "_", "-", "aaaa"]


@pytest.fixture(scope="module")
def library():
    return tokenizers.Tokenizer.from_file(bpe.default_tokenizer())


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(1)
    made = ["".join(rng.choices(LETTERS, k=rng.randint(0, 40))) for _ in range(1500)]
    return [*made, "", " ", "  ", "a ", "a  ", " a", "aaaaaaaaaa", "<|endoftext|><|endoftext|>"]


@pytest.mark.parametrize("make", [bpe.ByteBPE, token_files.LibraryCoder])
def test_ids_are_the_library_s(make, library, texts):
    coder = make(bpe.default_tokenizer())
    want = [e.ids for e in library.encode_batch(texts, add_special_tokens=False)]
    assert [np.frombuffer(x, "<u4").tolist() for x in coder.encode_packed(texts)] == want


def test_decoding_is_the_library_s(library, texts):
    coder, rng = bpe.load(bpe.default_tokenizer()), random.Random(2)
    for ids in [*(library.encode(t, add_special_tokens=False).ids for t in texts[:300]), *([rng.randrange(50257) for _ in range(9)] for _ in range(300))]:
        assert coder.decode(np.array(ids, np.int64)) == library.decode(ids, skip_special_tokens=False)


def test_long_texts_are_cut_where_no_piece_crosses(library, monkeypatch):
    text = "  Some words, and\n\n more  of them " * 300
    monkeypatch.setattr(bpe, "CHUNK", 97)
    parts = list(bpe.segments(text, 97))
    assert "".join(parts) == text and len(parts) > 20
    coder = bpe.load(bpe.default_tokenizer())
    got = b"".join(x for _, x, _ in bpe.packed_texts([text], coder.encode_packed))
    assert np.frombuffer(got, "<u4").tolist() == library.encode(text, add_special_tokens=False).ids


def test_memory_of_units_is_bounded(library):
    coder = bpe.ByteBPE(bpe.default_tokenizer())
    coder.known.limit = 5
    for k in range(30):
        text = f"word{k} other{k % 3} again"
        assert coder.encode(text).tolist() == library.encode(text, add_special_tokens=False).ids
    assert len(coder.known.young) <= 12


def rows_of(spark):
    return spark.createDataFrame([(3, "b c", 1), (1, None, 2), (None, "x", 3), (2, "", 4), (3, "b c", 5), (3, "a", 6), (None, None, 7)], "doc_id long, text string, ids int")


def test_round_trip_of_odd_rows(spark, library):
    got = bpe.round_trip_digests(rows_of(spark)).collect()
    assert len(got) == 7
    for r in got:
        if r["doc_id"] in (1, 2):
            assert (r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) == (0, *[hashlib.sha256(b"").hexdigest()] * 2)
    assert bpe.round_trip_digests(rows_of(spark).where("false")).count() == 0


def test_encode_and_decode_columns(spark, library):
    ids = bpe.encode_column(rows_of(spark))
    back = sorted((str(r["doc_id"]), r["text"]) for r in bpe.decode_column(ids).collect())
    assert back == sorted((str(r["doc_id"]), r["text"] or "") for r in rows_of(spark).collect())


def test_query_matches_the_library(spark, sf_dir, library):
    text = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    ids = {k: library.encode(t, add_special_tokens=False).ids for k, t in text.items()}
    for r in queries.op9_bpe_round_trip(spark, sf_dir).collect():
        k = r["doc_id"]
        assert r["n_tokens"] == len(ids[k]) and r["ids_sha256"] == hashlib.sha256(",".join(map(str, ids[k])).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(text[k].encode()).hexdigest()
    start, got = 0, {r["doc_id"]: r for r in queries.op10_token_files(spark, sf_dir).collect()}
    for k in sorted(text):
        packed = np.array([*ids[k], 0], "<u4")
        assert (got[k]["start"], got[k]["n_tokens"], got[k]["ids_crc32"]) == (start, len(packed), zlib.crc32(packed.tobytes()))
        start += len(packed)


def test_files_of_odd_rows(spark, tmp_path, library):
    stored = token_files.write(rows_of(spark), f"file://{tmp_path}/t", frame_bytes=8)
    got = token_files.read(spark, stored).orderBy("start").collect()
    word = {t: [*library.encode(t, add_special_tokens=False).ids, 0] for t in ("b c", "x", "a")}
    assert [r["id"] for r in got] == [1, 2, 3, 3, 3, None, None]
    assert sorted(map(list, (r["ids"] for r in got[2:5]))) == sorted([word["b c"], word["b c"], word["a"]])
    assert got[0]["ids"] == [0] and sorted(map(len, (r["ids"] for r in got[5:]))) == sorted([1, len(word["x"])])
    assert token_files.TokenFiles.load(stored.root) == stored
    assert [x.tolist() for x in token_files.lookup(stored, {2})[2]] == [[0]]
    empty = token_files.write(rows_of(spark).where("false"), f"file://{tmp_path}/e")
    assert token_files.read_digests(spark, empty).count() == 0


def test_reader_fetches_only_the_frames_it_needs(spark, tmp_path):
    rows = spark.createDataFrame([(i, "some words here " * 50) for i in range(40)], "doc_id long, text string").coalesce(1)
    stored = token_files.write(rows, f"file://{tmp_path}/t", frame_bytes=256)
    system, folder = fs.FileSystem.from_uri(stored.root)
    with system.open_input_file(f"{folder}/{stored.files[0]['file']}") as source:
        reader = token_files.FrameReader(source)
        before = reader.frames_read
        assert len(reader.document(0)) == reader.lengths[0]
        assert reader.frames_read - before <= reader.lengths[0] * 4 // 256 + 2 < len(reader.entries)


def test_damage_is_noticed(spark, tmp_path):
    stored = token_files.write(spark.createDataFrame([(1, "a b c d e f")], "doc_id long, text string"), f"file://{tmp_path}/t")
    file = tmp_path / "t" / stored.files[0]["file"]
    import struct

    import zstandard

    raw = bytearray(file.read_bytes())
    assert zstandard.ZstdDecompressor().decompressobj().decompress(bytes(raw))  # any reader opens it
    at = len(raw) - 9 - 12 * 2 + 8  # checksum of the first of two frames
    raw[at : at + 4] = struct.pack("<I", 1)
    file.write_bytes(bytes(raw))
    with pytest.raises(Exception, match="checksum"):
        token_files.lookup(stored, {1})


def test_workers_keep_no_units_after_their_task(spark):
    bpe.encode_column(spark.range(400).selectExpr("id AS doc_id", "concat('word', id, ' other', id * 7) AS text").repartition(8)).collect()
    path = bpe.default_tokenizer()

    def held(batches):
        rows, known = sum(b.num_rows for b in batches), bpe.load(path).known
        yield pa.RecordBatch.from_pydict({"rows": [rows], "units": [len(known.young) + len(known.old)]})

    found = spark.range(64).repartition(8).mapInArrow(held, "rows long, units long").collect()
    assert sum(r["rows"] for r in found) == 64
    assert {r["units"] for r in found} == {0}


def test_encode_column_gives_all_texts_when_a_batch_falls_into_pieces(spark):
    texts = [None, "", *(f"so {k} many words here " * 4000 for k in range(40)), None, "end"]
    assert sum(len(t or "") for t in texts) > 3 * bpe.HELD
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)
    coder = bpe.load(bpe.default_tokenizer())
    got = {r["doc_id"]: r["ids"] for r in bpe.encode_column(rows).collect()}
    assert got == {k: coder.encode(t).tolist() for k, t in enumerate(texts)}


def test_pieces_of_a_batch_are_bounded_and_whole():
    batch = pa.RecordBatch.from_pydict({"id": list(range(7)), "text": ["aa", None, "bbb", "c" * 20, "", "dd", "ee"]})
    pieces = list(in_pieces(batch, 1, 5))
    assert [p.column(0).to_pylist() for p in pieces] == [[0, 1, 2], [3], [4, 5, 6]]
    assert list(in_pieces(batch.slice(0, 0), 1, 5)) == []
