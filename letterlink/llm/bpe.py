"""Byte-level BPE encoding by batched numpy merge rounds, and decoding.

All symbols of many words lie in one flat array. Each round finds the rank of every neighbouring pair by binary search
over the sorted keys of all mergeable pairs, takes the lowest rank of each word by a segmented minimum, merges all of its
occurrences at once and drops finished words. Only pairs next to a merge are searched again in the next round.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Collection, Iterable, Iterator
from functools import lru_cache
from itertools import chain, filterfalse

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame

from letterlink.llm.common import bounded_chunks, frugal, in_pieces

#: Fixed value: the pattern by which byte-level BPE cuts a text into pieces that merges don't cross.
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Characters encoded at a time, units that a generation of a Python worker remembers, letters of the longest that it keeps,
#: and letters merged at a time; they only bound memory (to some 200 MB for units of usual length).
CHUNK, REMEMBERED, LONG, MERGED = 1 << 21, 400_000, 48, 1 << 19
#: Bytes of texts that `encode_column` holds as Python objects at a time, and units that a generation remembers there.
HELD, KEPT = 1 << 20, 100_000
_NO_RANK = np.iinfo(np.int64).max
_SHIFT = 20
#: A letter that texts hardly hold marks cuts: between a letter and a mark that is no apostrophe, around a lone line feed.
_CUT, _MARK, _FEED = "\x01", r"(\pL)([^\pL\pN\s\x01'])", r"([\pL\pN\pP\pS])\n([\pL\pN\pP\pS])"
#: Fixed value: white space as Unicode has it, with the four separators that Python adds.
_BLANK = r"[\t-\r\x1c-\x20\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}]"
_SAFE_CUT = re.compile(r"(?<=\S)(?= )")
_PLAIN_CUT = re.compile(r"(?<=\S)[ \n\t](?=\S)")


def default_tokenizer() -> str:
    from letterlink import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def byte_letters() -> dict[str, int]:
    """The printable letter that stands for each byte in vocabulary files of byte-level BPE."""
    plain = [*range(ord("!"), ord("~") + 1), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


def segments(text: str, limit: int = CHUNK) -> Iterator[str]:
    """Cut a long text before single blanks, tabs or line feeds between words, where no piece of the pattern crosses."""
    first = 0
    while len(text) - first > limit:
        cut = _PLAIN_CUT.search(text, first + limit)
        if not cut:
            break
        yield text[first : cut.start()]
        first = cut.start()
    yield text[first:]


class Remembered:
    """A dictionary of bounded size: what has not been asked for in the last generation or two is forgotten."""

    def __init__(self, limit: int = REMEMBERED):
        self.limit, self.young, self.old, self.long = limit, {}, {}, []

    def age(self) -> None:
        """Begin a new generation if this one is full; what is in `young` stays there until the next call."""
        if len(self.young) > self.limit:
            self.old, self.young = self.young, {}

    def missing(self, wanted: Collection[str]) -> set[str]:
        """Those that are not known; the others are in `young` afterwards."""
        out = set(filterfalse(self.young.__contains__, wanted))
        if out and (known := out & self.old.keys()):
            self.young.update([(x, self.old[x]) for x in known])
            out -= known
        self.long += [x for x in out if len(x) > LONG]
        return out

    def forget_long(self) -> None:
        for x in self.long:
            self.young.pop(x, None)
        self.long.clear()

    def forget(self) -> None:
        self.young, self.old = {}, {}
        self.long.clear()


class UnitCoder:
    """Encodes texts unit by unit and remembers a bounded number of units; `encode_pieces` encodes what new ones are made of.

    A text is cut where a piece of the pattern ends whatever follows, so that the units, encoded one by one, give what the
    whole text gives: before a space after a word, between a letter and a mark, around a line feed that stands alone. A space
    beside other white space and special tokens take a slower way; the strings of the latter get their own ids, as the
    tokenizers library does by default.
    """

    def __init__(self, special: dict[str, int]):
        self.special = special
        self.special_cut = re.compile("|".join(f"({re.escape(x)})" for x in sorted(special, key=len, reverse=True))) if special else None
        self.piece = regex.compile(PIECES)
        self.known = Remembered()
        self.odd = "|".join([f"{_BLANK} {_BLANK}", f"{_BLANK} $", _CUT, *(f"(?:{re.escape(x)})" for x in special)])

    def encode_pieces(self, pieces: list[str]) -> list[bytes]:
        """Ids of each piece of the pattern, as little-endian unsigned 32-bit integers."""
        raise NotImplementedError

    def learn(self, new: set[str]) -> None:
        """Remember the units that are not known; letters alone, after a space or not, are one piece."""
        known, plain, cut = self.known.young, [], {}
        for u in new:
            if (u[1:] if u[0] == " " and len(u) > 1 else u).isalpha():
                plain.append(u)
            else:
                cut[u] = self.piece.findall(u)
        known.update(zip(plain, self.encode_pieces(plain), strict=True))
        fresh = [p for p in set(chain.from_iterable(cut.values())) if p not in known]
        pieces = dict(zip(fresh, self.encode_pieces(fresh), strict=True))
        known.update([(u, b"".join([known[p] if p in known else pieces[p] for p in ps])) for u, ps in cut.items()])

    def encode_packed(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian unsigned 32-bit integers; each distinct unit of the texts is looked up once."""
        column = pa.array(texts, pa.string())
        odd = pc.match_substring_regex(column, self.odd).to_numpy(zero_copy_only=False)
        plain, apart = column.filter(pa.array(~odd)), {k: self._parts(texts[k]) for k in np.flatnonzero(odd).tolist()}
        plain = pc.replace_substring(plain, " ", f"{_CUT} ")
        plain = pc.replace_substring_regex(plain, _MARK, f"\\1{_CUT}\\2")
        plain = pc.replace_substring_regex(plain, _FEED, f"\\1{_CUT}\n{_CUT}\\2")
        lists = pc.split_pattern(plain, _CUT)
        coded = lists.flatten().dictionary_encode()
        distinct = coded.dictionary.to_pylist()

        self.known.age()
        wanted = {x for own in apart.values() for part in own if not isinstance(part, bytes) for x in part}
        if new := self.known.missing(wanted.union(distinct) - {""}):
            self.learn(new)
        known = self.known.young
        known[""] = b""
        units = pa.array(list(map(known.__getitem__, distinct)), pa.binary()).take(coded.indices)
        out: list[bytes] = [b""] * len(texts)
        if len(units):
            ends = np.frombuffer(units.buffers()[1], np.int32, len(units) + 1, units.offset * 4)[lists.offsets.to_numpy()].tolist()
            packed = units.buffers()[2]
            for k, a, b in zip(np.flatnonzero(~odd).tolist(), ends, ends[1:], strict=False):
                if b > a:
                    out[k] = packed[a:b].to_pybytes()
        for k, own in apart.items():
            out[k] = b"".join([x if isinstance(x, bytes) else b"".join(map(known.__getitem__, x)) for x in own])
        self.known.forget_long()
        return out

    def _parts(self, text: str) -> list[list[str] | bytes]:
        """Units of a text with other white space or special tokens, and the packed ids of the latter."""
        parts = self.special_cut.split(text) if self.special_cut else [text]
        return [np.array([self.special[p]], "<u4").tobytes() if p in self.special else _SAFE_CUT.split(p) for p in parts if p]

    def encode(self, text: str | None) -> np.ndarray:
        return np.frombuffer(b"".join(self.encode_packed([s])[0] for s in segments(text or "")), "<u4")


class ByteBPE(UnitCoder):
    """Encoder and decoder of one tokenizer file; as the tokenizers library does without added special tokens."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        letters, vocab = byte_letters(), spec["model"]["vocab"]
        pairs = [m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"]]
        keys = np.array([(vocab[a] << _SHIFT) | vocab[b] for a, b in pairs], np.int64)
        order = np.argsort(keys, kind="stable")
        self.keys, self.ranks = keys[order], np.arange(len(pairs), dtype=np.int64)[order]
        self.merged = np.array([vocab[a + b] for a, b in pairs], np.int64)
        self.first = np.zeros(256, np.int64)
        for letter, byte in letters.items():
            self.first[byte] = vocab[letter]
        super().__init__({x["content"]: x["id"] for x in spec.get("added_tokens", ())})
        self.bytes = {i: bytes(letters[c] for c in token) for token, i in vocab.items() if token not in self.special}
        self.bytes |= {i: token.encode() for token, i in self.special.items()}

    def rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        key = (left << _SHIFT) | right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.ranks[at], _NO_RANK) if len(self.keys) else np.full(len(key), _NO_RANK)

    def merge_words(self, words: list[bytes]) -> list[np.ndarray]:
        """Token ids of each word, none of which a merge may leave."""
        out: list[np.ndarray] = [np.zeros(0, np.int64)] * len(words)
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        names = np.flatnonzero(sizes)
        symbols = self.first[np.frombuffer(b"".join(words), np.uint8)]
        word = np.repeat(np.arange(len(names)), sizes[names])
        rank = np.full(len(symbols), _NO_RANK)
        inside = np.flatnonzero(word[1:] == word[:-1])
        rank[inside] = self.rank(symbols[inside], symbols[inside + 1])
        while len(symbols):
            starts = np.flatnonzero(np.r_[True, word[1:] != word[:-1]])
            lowest = np.minimum.reduceat(rank, starts)
            done = lowest == _NO_RANK
            if done.any():
                ends = np.r_[starts[1:], len(symbols)]
                for w in np.flatnonzero(done):
                    out[names[word[starts[w]]]] = symbols[starts[w] : ends[w]]
                keep = np.repeat(~done, ends - starts)
                symbols, word, rank = symbols[keep], word[keep], rank[keep]
                if not len(symbols):
                    break
                starts, lowest = np.flatnonzero(np.r_[True, word[1:] != word[:-1]]), lowest[~done]
            lengths = np.diff(np.r_[starts, len(symbols)])
            hit = np.flatnonzero(rank == np.repeat(lowest, lengths))
            # of pairs that overlap (a a a), every second one merges, from the left
            run = np.r_[True, np.diff(hit) != 1]
            offset = np.arange(len(hit)) - np.flatnonzero(run)[np.cumsum(run) - 1]
            hit = hit[offset % 2 == 0]
            symbols[hit] = self.merged[rank[hit]]
            keep = np.ones(len(symbols), bool)
            keep[hit + 1] = False
            place = np.cumsum(keep) - 1
            symbols, word, rank = symbols[keep], word[keep], rank[keep]
            again = np.unique(np.r_[place[hit], place[hit] - 1])
            again = again[again >= 0]
            rank[again] = _NO_RANK
            again = again[again + 1 < len(symbols)]
            again = again[word[again] == word[again + 1]]
            rank[again] = self.rank(symbols[again], symbols[again + 1])
        return out

    def encode_pieces(self, pieces: list[str]) -> list[bytes]:
        """Ids of each piece; those of about MERGED letters are merged at a time."""
        return [x.astype("<u4").tobytes() for a, b in bounded_chunks(pieces, MERGED) for x in self.merge_words([p.encode() for p in pieces[a:b]])]

    def decode_bytes(self, ids: np.ndarray) -> bytes:
        return b"".join(map(self.bytes.get, ids.tolist(), _endless_empty()))

    def decode(self, ids: np.ndarray) -> str:
        """Text of the ids; bytes that are no UTF-8 become U+FFFD, ids outside the vocabulary are skipped."""
        return self.decode_bytes(ids).decode("utf-8", "replace")


def _endless_empty() -> Iterator[bytes]:
    while True:
        yield b""


@lru_cache(maxsize=4)
def load(path: str) -> ByteBPE:
    return ByteBPE(path)


def packed_texts(texts: list[str | None], encode) -> Iterator[tuple[int, bytes, bool]]:
    """(row, ids of a segment, whether it is the row's last), a bounded number of characters at a time."""
    for a, b in bounded_chunks(texts, CHUNK):
        if b - a == 1 and texts[a] and len(texts[a]) > CHUNK:
            last = None
            for s in segments(texts[a]):
                if last is not None:
                    yield a, last, False
                last = encode([s])[0]
            yield a, last, True
        else:
            for i, ids in enumerate(encode([t or "" for t in texts[a:b]]), a):
                yield i, ids, True


def encode_column(df: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", path: str | None = None) -> DataFrame:
    """(id, ids): the token ids of every text as an array; a null or empty text gives an empty array.

    A batch of some 10,000 texts is encoded piece by piece, and what a task remembers goes when it ends: a Python worker lives
    on into other stages, beside an executor that has little room.
    """
    path = path or default_tokenizer()

    @frugal
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = load(path)
        bpe.known.limit = KEPT
        try:
            for batch in batches:
                for piece in in_pieces(batch, 1, HELD):
                    sizes, parts = np.zeros(piece.num_rows, np.int64), []
                    for i, ids, _ in packed_texts(piece.column(1).to_pylist(), bpe.encode_packed):
                        parts.append(ids)
                        sizes[i] += len(ids) // 4
                    lists = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(sizes)].astype(np.int32)), pa.array(np.frombuffer(b"".join(parts), "<i4")))
                    yield pa.RecordBatch.from_arrays([piece.column(0), lists], ["id", "ids"])
        finally:
            bpe.known.forget()

    kind = df.schema[id_column].dataType.simpleString()
    return df.select(df[id_column].alias("id"), df[text_column].alias("text")).mapInArrow(run, f"id {kind}, ids array<int>").withColumnRenamed("id", id_column)


def decode_column(df: DataFrame, *, id_column: str = "doc_id", ids_column: str = "ids", path: str | None = None) -> DataFrame:
    """(id, text) from (id, ids); null ids give an empty text."""
    path = path or default_tokenizer()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = load(path)
        for batch in batches:
            texts = [bpe.decode(np.asarray(ids or [], np.int64)) for ids in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], ["id", "text"])

    kind = df.schema[id_column].dataType.simpleString()
    return df.select(df[id_column].alias("id"), df[ids_column].alias("ids")).mapInArrow(run, f"id {kind}, text string").withColumnRenamed("id", id_column)


def round_trip_digests(df: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", path: str | None = None) -> DataFrame:
    """Encode every whole text, decode its ids, and return digests of both.

    Columns: id, n_tokens, ids_sha256 (of the decimal ids, joined by commas), decoded_sha256 (of the decoded UTF-8).
    A null text counts as empty. Each row gives one row, whatever its id; the encoder sees a bounded number of characters
    at a time, so a very long text only needs memory for its own bytes. Other columns are dropped.
    """
    path = path or default_tokenizer()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = load(path)
        decimal = [str(i).encode() for i in range(max(bpe.bytes) + 1)].__getitem__
        for batch in batches:
            rows: list[tuple[int, str, str]] = []
            n, coded, decoded = 0, hashlib.sha256(), hashlib.sha256()
            for _, packed, last in packed_texts(batch.column(1).to_pylist(), bpe.encode_packed):
                ids = np.frombuffer(packed, "<u4")
                if len(ids):
                    coded.update(b"," * bool(n) + b",".join(map(decimal, ids.tolist())))
                    # a segment ends before a space, so its bytes are whole letters
                    decoded.update(bpe.decode(ids).encode())
                n += len(ids)
                if last:
                    rows.append((n, coded.hexdigest(), decoded.hexdigest()))
                    n, coded, decoded = 0, hashlib.sha256(), hashlib.sha256()
            columns = [pa.array([r[k] for r in rows], t) for k, t in enumerate((pa.int64(), pa.string(), pa.string()))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], ["id", "n_tokens", "ids_sha256", "decoded_sha256"])

    kind = df.schema[id_column].dataType.simpleString()
    out = df.select(df[id_column].alias("id"), df[text_column].alias("text")).mapInArrow(run, f"id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")
    return out.withColumnRenamed("id", id_column)
