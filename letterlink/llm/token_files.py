"""Token ids in seekable binary files: independent zstandard frames, a trailing seek table, a checksum for each frame.

A file holds the ids of consecutive documents as little-endian unsigned 32-bit integers, cut into frames of equal
uncompressed length; then one frame with the directory of its documents; then the seek table, in the layout of the public
seekable zstandard format (a skippable frame of one entry per frame, ended by a fixed footer). Any zstandard reader can
decompress the file; a reader of this module fetches only the frames that hold the documents asked for.
"""

from __future__ import annotations

import json
import os
import struct
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from letterlink.llm.bpe import UnitCoder, byte_letters, default_tokenizer, packed_texts
from letterlink.llm.common import fresh_path

#: Fixed values of the seekable format: magic of the skippable frame and of the footer, and the flag "entries have checksums".
SKIPPABLE_MAGIC, FOOTER_MAGIC, HAS_CHECKSUMS = 0x184D2A5E, 0x8F92EAB1, 0x80
FRAME_BYTES = 1 << 18
LEVEL = 1


class LibraryCoder(UnitCoder):
    """Encodes with the byte-level BPE model of the tokenizers library, the distinct pieces of new units one by one.

    Pieces are cut here: the library's own way through a text costs several times as much (see the README).
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        library = Tokenizer.from_file(path)
        self.model = library.model
        self.letters = {byte: x for x, byte in byte_letters().items()}
        super().__init__({t.content: i for i, t in library.get_added_tokens_decoder().items()})

    def encode_pieces(self, pieces: list[str]) -> list[bytes]:
        letters, tokenize = self.letters, self.model.tokenize
        found = (tokenize(p.encode().decode("latin-1").translate(letters)) for p in pieces)
        return [struct.pack(f"<{len(ts)}I", *[t.id for t in ts]) for ts in found]


@lru_cache(maxsize=4)
def coder(path: str) -> LibraryCoder:
    return LibraryCoder(path)


class FrameWriter:
    """Appends documents to one file; keeps at most one uncompressed frame and the directory in memory."""

    def __init__(self, out, *, frame_bytes: int = FRAME_BYTES, level: int = LEVEL):
        self.out, self.frame_bytes = out, frame_bytes
        self.zstd = zstandard.ZstdCompressor(level=level, write_content_size=True)
        self.waiting, self.entries = bytearray(), []
        self.names: list = []
        self.lengths: list[int] = []
        self.ids = 0
        self.open_length = 0

    def _frame(self, data: bytes) -> None:
        packed = self.zstd.compress(data)
        self.out.write(packed)
        self.entries.append((len(packed), len(data), xxhash.xxh64_intdigest(data) & 0xFFFFFFFF))

    def add(self, packed: bytes) -> None:
        """Ids of the document under way."""
        self.waiting += packed
        self.open_length += len(packed) // 4
        while len(self.waiting) >= self.frame_bytes:
            self._frame(bytes(self.waiting[: self.frame_bytes]))
            del self.waiting[: self.frame_bytes]

    def end_document(self, name) -> None:
        self.names.append(name)
        self.lengths.append(self.open_length)
        self.ids += self.open_length
        self.open_length = 0

    def close(self, kind: pa.DataType) -> None:
        if self.waiting:
            self._frame(bytes(self.waiting))
        sink = pa.BufferOutputStream()
        with pa.ipc.new_stream(sink, pa.schema([("id", kind), ("length", pa.int64())])) as w:
            w.write_batch(pa.RecordBatch.from_arrays([pa.array(self.names, kind), pa.array(self.lengths, pa.int64())], ["id", "length"]))
        self._frame(sink.getvalue().to_pybytes())
        table = b"".join(struct.pack("<III", *e) for e in self.entries)
        footer = struct.pack("<IBI", len(self.entries), HAS_CHECKSUMS, FOOTER_MAGIC)
        self.out.write(struct.pack("<II", SKIPPABLE_MAGIC, len(table) + len(footer)) + table + footer)


class FrameReader:
    """Reads documents of one file by position, decompressing only the frames that hold them."""

    def __init__(self, source):
        self.source = source
        size = source.size()
        n, flags, magic = struct.unpack("<IBI", source.read_at(9, size - 9))
        if magic != FOOTER_MAGIC or flags != HAS_CHECKSUMS:
            raise ValueError("no seek table with checksums at the end of the file")
        self.entries = np.frombuffer(source.read_at(12 * n, size - 9 - 12 * n), "<u4").reshape(n, 3).astype(np.int64)
        self.at = np.r_[0, np.cumsum(self.entries[:, 0])]
        self.from_byte = np.r_[0, np.cumsum(self.entries[:-1, 1])]
        self.frames_read = 0
        directory = pa.ipc.open_stream(self.frame(n - 1)).read_all()
        self.names, self.lengths = directory.column("id"), directory.column("length").to_numpy()
        self.starts = np.r_[0, np.cumsum(self.lengths)].astype(np.int64)

    def frame(self, k: int) -> bytes:
        data = zstandard.ZstdDecompressor().decompress(self.source.read_at(int(self.entries[k, 0]), int(self.at[k])), max_output_size=int(self.entries[k, 1]))
        if len(data) != self.entries[k, 1] or xxhash.xxh64_intdigest(data) & 0xFFFFFFFF != self.entries[k, 2]:
            raise ValueError(f"frame {k} does not match its checksum")
        self.frames_read += 1
        return data

    def document(self, position: int) -> np.ndarray:
        return self.span(int(self.starts[position]), int(self.starts[position + 1]))

    def span(self, first: int, end: int) -> np.ndarray:
        """Ids from `first` to before `end`, counted within the file."""
        if first >= end:
            return np.zeros(0, "<u4")
        a, b = first * 4, end * 4
        k = int(np.searchsorted(self.from_byte, a, "right")) - 1
        parts = []
        while a < b:
            data = self.frame(k)
            base = int(self.from_byte[k])
            parts.append(data[a - base : b - base])
            a, k = base + len(data), k + 1
        return np.frombuffer(b"".join(parts), "<u4")

    def documents(self) -> Iterator[tuple[object, int, bytes, bool]]:
        """All documents in order as (id, first id's place, bytes of some ids, whether they are its last), frame by frame."""
        k, held = 0, memoryview(b"")
        for name, first, length in zip(self.names.to_pylist(), self.starts[:-1].tolist(), self.lengths.tolist(), strict=True):
            left = length * 4
            while True:
                if not held and left:
                    held, k = memoryview(self.frame(k)), k + 1
                take = held[:left]
                held, left = held[left:], left - len(take)
                yield name, first, bytes(take), not left
                if not left:
                    break


@dataclass(frozen=True)
class TokenFiles:
    """A folder of token files and its manifest: one row for each file, in the order of the ids."""

    root: str
    files: list[dict]

    @classmethod
    def load(cls, root: str) -> TokenFiles:
        system, path = fs.FileSystem.from_uri(root)
        with system.open_input_stream(f"{path}/manifest.json") as f:
            return cls(root, json.loads(f.read())["files"])


def write(df: DataFrame, root: str | None = None, *, id_column: str = "doc_id", text_column: str = "text", path: str | None = None, end_id: int = 0, frame_bytes: int = FRAME_BYTES) -> TokenFiles:
    """Encode every whole text with the tokenizers library and write token files in ascending order of the ids.

    Nulls among the ids come last, equal ids in an order that their texts fix; a null or empty text gives `end_id` alone.
    Each attempt of a task writes a file of its own name, and the manifest, written last, lists those of the attempts
    that counted: a lost executor or a second attempt leaves no wrong file in it. `root` may be any URI that Arrow opens;
    by default a new folder in the shared one. One row for each file comes to the driver.
    """
    spark, path = df.sparkSession, path or default_tokenizer()
    root = root or fresh_path(spark, "tokens")
    root = root if "://" in root or root.startswith("file:") else f"file://{os.path.abspath(root)}"
    system, folder = fs.FileSystem.from_uri(root)
    system.create_dir(folder, recursive=True)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, made = TaskContext.get().partitionId(), None
        where, inside = fs.FileSystem.from_uri(root)
        name = f"part-{part:06d}-{uuid.uuid4().hex}.zst"
        encode = coder(path).encode_packed
        for batch in batches:
            if not batch.num_rows:
                continue
            if made is None:
                out = where.open_output_stream(f"{inside}/{name}", compression=None)
                made = FrameWriter(out, frame_bytes=frame_bytes)
            names, kind = batch.column(0).to_pylist(), batch.column(0).type
            for i, ids, last in packed_texts(batch.column(1).to_pylist(), encode):
                made.add(ids)
                if last:
                    made.add(struct.pack("<I", end_id))
                    made.end_document(names[i])
        if made is not None:
            made.close(kind)
            out.close()
            yield pa.RecordBatch.from_pydict({"part": [part], "file": [name], "docs": [len(made.names)], "ids": [made.ids]})

    rows = df.select(df[id_column].alias("id"), df[text_column].alias("text"))
    # the hash parts rows of one id, or of none, that are too many for a task
    order = [F.col("id").asc_nulls_last(), F.xxhash64("text").asc()]
    ranged = rows.repartitionByRange(*order).sortWithinPartitions(*order, F.col("text").asc_nulls_first())
    done = sorted(ranged.mapInArrow(run, "part long, file string, docs long, ids long").collect(), key=lambda r: r["part"])
    files, base = [], 0
    for r in done:
        files.append({"file": r["file"], "docs": r["docs"], "ids": r["ids"], "base": base})
        base += r["ids"]
    with system.open_output_stream(f"{folder}/manifest.json") as f:
        f.write(json.dumps({"end_id": end_id, "id_type": df.schema[id_column].dataType.simpleString(), "ids": base, "files": files}).encode())
    return TokenFiles(root, files)


def read(spark: SparkSession, stored: TokenFiles, kind: str = "bigint") -> DataFrame:
    """(id, start, ids): every document of the files, its ids as an array."""
    return _scan(spark, stored, kind, "ids array<bigint>", lambda parts, name, start: [np.frombuffer(b"".join(parts), "<u4").astype(np.int64)], [pa.list_(pa.int64())])


def read_digests(spark: SparkSession, stored: TokenFiles, kind: str = "bigint") -> DataFrame:
    """(id, start, n_tokens, ids_crc32): every document of the files; start counts the ids of all documents before it."""

    def digest(parts, name, start):
        n, crc = 0, 0
        for p in parts:
            n, crc = n + len(p) // 4, zlib.crc32(p, crc)
        return [n, crc]

    return _scan(spark, stored, kind, "n_tokens bigint, ids_crc32 bigint", digest, [pa.int64(), pa.int64()])


def _scan(spark: SparkSession, stored: TokenFiles, kind: str, columns: str, digest, kinds: list[pa.DataType]) -> DataFrame:
    root = stored.root
    names = ["id", "start", *(c.split()[0] for c in columns.split(", "))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, folder = fs.FileSystem.from_uri(root)
        for batch in batches:
            for file, base in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                with system.open_input_file(f"{folder}/{file}") as source:
                    reader, rows, parts, size = FrameReader(source), [], [], 0
                    for name, first, data, last in reader.documents():
                        parts.append(data)
                        size += len(data)
                        if last:
                            rows.append([name, base + first, *digest(parts, name, base + first)])
                            parts = []
                            if len(rows) >= 4096 or size >= 1 << 24:
                                yield _batch(rows, names, [reader.names.type, pa.int64(), *kinds])
                                rows, size = [], 0
                    if rows:
                        yield _batch(rows, names, [reader.names.type, pa.int64(), *kinds])

    listed = spark.createDataFrame([(f["file"], f["base"]) for f in stored.files], "file string, base bigint")
    return listed.repartition(max(1, len(stored.files)), "file").mapInArrow(run, f"id {kind}, start bigint, {columns}")


def _batch(rows: list[list], names: list[str], kinds: list[pa.DataType]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate(kinds)], names)


def lookup(stored: TokenFiles, wanted: set) -> dict[object, list[np.ndarray]]:
    """Ids of the documents asked for, read from the files by the driver; a small set, as a serving process would ask."""
    system, folder = fs.FileSystem.from_uri(stored.root)
    out: dict[object, list[np.ndarray]] = {}
    for f in stored.files:
        with system.open_input_file(f"{folder}/{f['file']}") as source:
            reader = FrameReader(source)
            for i, name in enumerate(reader.names.to_pylist()):
                if name in wanted:
                    out.setdefault(name, []).append(reader.document(i))
    return out
